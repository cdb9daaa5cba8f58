"""SQL common table expressions for the oracles: the frame views of the given tables.

Written apart from the Spark side, for DuckDB: joins and unnesting instead of lambdas
over structs where that is possible.
"""

import re

from framewise.functions.pyramid import weights

_W29 = str(weights(29)[0])


def _byte(word: str, k: int) -> str:
    return f"('0x' || substr(md5({word}), {2 * k + 1}, 2))::INT"


def _word_frames(name: str, rows: str) -> str:
    cols = ", ".join(f"{_byte('w', k)} AS {c}" for k, c in enumerate(("br", "bg", "bb", "fr", "fg", "fb")))
    return f"""
{name}_w AS (SELECT video_id, shot_no, unnest(ws) AS w, generate_subscripts(ws, 1) AS pos FROM
  (SELECT video_id, shot_no, list_filter(regexp_split_to_array(text, '\\s+'), lambda x: x <> '') AS ws FROM ({rows}))),
{name} AS (SELECT video_id::BIGINT AS video_id, shot_no::INT AS shot_no, row_number() OVER (PARTITION BY video_id ORDER BY shot_no, pos)::INT AS frame_no, {cols} FROM {name}_w)"""


#: cf: frames of conversations, turns as shots.
CONVERSATIONS = _word_frames("cf", "SELECT conv_id AS video_id, turn + 1 AS shot_no, text FROM conversations")
#: df: frames of documents, lines as shots.
DOCUMENTS = _word_frames(
    "df",
    "SELECT doc_id AS video_id, i AS shot_no, ls[i] AS text FROM (SELECT doc_id, string_split(text, chr(10)) AS ls, unnest(generate_series(1, len(string_split(text, chr(10))))) AS i FROM documents)",
)


def strips(flash: bool = False, pattern: str = "distinct", scale: int = 512, fade: bool = False) -> str:
    """sf: strips with planted cuts; columns video_id, shot_no, frame_no, pan, r, g, b (lists), br, bg, bb, fr, fg, fb."""
    slots = "SELECT vec_id // 10 AS video_id, (vec_id % 10)::INT AS slot, vec_id AS len_id, label, q FROM sf_v"
    if pattern == "fig5":
        slots = (
            "SELECT t.video_id, s.slot::INT AS slot, t.video_id * 10 + s.slot AS len_id, v.label, v.q FROM (SELECT DISTINCT vec_id // 4 AS video_id FROM sf_v) t "
            "CROSS JOIN (VALUES (0,0),(1,1),(2,0),(3,1),(4,2),(5,0),(6,2),(7,3),(8,3),(9,3)) s(slot, base) JOIN sf_v v ON v.vec_id = t.video_id * 4 + s.base"
        )
    boost = "(CASE WHEN f = 2 AND slot % 4 = 3 THEN 100 ELSE 0 END)" if flash else "0"
    line = lambda d: f"list_transform(range(0, 29), lambda i: least(255, q[((i + f * pan + {d}) % 64 + 1)::INT] + {boost}))"
    sign = lambda c: f"((2 * list_sum(list_transform(range(1, 30), lambda i: {c}[i] * ({_W29})[i])) + 8000) // 16000)::INT"
    many, change = "3 + (len_id * 7) % 8", ""
    shots = f"SELECT video_id, slot, (label % 3)::INT AS pan, q, unnest(range(0, {many}))::INT AS f FROM sf_s"
    if fade:
        change = ", change"
        shots = f"""SELECT video_id, slot, pan, f, CASE WHEN j > 0 THEN list_transform(range(1, 65), lambda i: (q[i] * (4 - j) + nq[i] * j) // 4) ELSE q END AS q,
          (CASE WHEN j > 0 THEN slot + 2 WHEN f = 0 AND slot > 0 THEN slot + 1 END)::INT AS change FROM
          (SELECT *, CASE WHEN nq IS NULL THEN 0 ELSE greatest(0, f - n + 4) END AS j FROM
            (SELECT *, unnest(range(0, n))::INT AS f FROM (SELECT video_id, slot, (label % 3)::INT AS pan, q, {many} AS n, CASE WHEN slot % 2 = 0 THEN lead(q) OVER (PARTITION BY video_id ORDER BY slot) END AS nq FROM sf_s)))"""
    return f"""
sf_v AS (SELECT vec_id, label, list_transform(embedding, lambda e: least(255, greatest(0, floor(e::DOUBLE * {scale} + 128)))::INT) AS q FROM embeddings),
sf_s AS ({slots}),
sf_f AS ({shots}),
sf_l AS (SELECT video_id, slot, f, pan{change}, {line(0)} AS r, {line(21)} AS g, {line(42)} AS b, q[f + 1] AS fr, q[f + 22] AS fg, q[f + 43] AS fb FROM sf_f),
sf AS (SELECT video_id::BIGINT AS video_id, slot + 1 AS shot_no, row_number() OVER (PARTITION BY video_id ORDER BY slot, f)::INT AS frame_no, pan{change}, r, g, b,
       {sign('r')} AS br, {sign('g')} AS bg, {sign('b')} AS bb, fr, fg, fb FROM sf_l)"""


def verdicts(sign_tol: float = 1, sig_min: float = 0.9, run_min: float = 0.4, stages: tuple[int, ...] = (1, 2, 3), frames: str = "sf", name: str = "cv", length: int = 29) -> str:
    """cv over sf (or as named): video_id, frame_no, is_cut, stage, score. Runs by gaps and islands over (shift, position)."""
    one = f"greatest(abs(br - pbr), abs(bg - pbg), abs(bb - pbb)) * 100 < {sign_tol} * 256" if 1 in stages else "false"
    two = f"NOT one AND equal >= {sig_min} * {length}" if 2 in stages else "false"
    last = max(stages)
    run = "coalesce(s.run, 0)" if 3 in stages else "0"
    sql = f"""
cv_p AS (SELECT video_id, frame_no, r, g, b, br, bg, bb, lag(r) OVER w AS pr, lag(g) OVER w AS pg, lag(b) OVER w AS pb, lag(br) OVER w AS pbr, lag(bg) OVER w AS pbg, lag(bb) OVER w AS pbb
  FROM {frames} WINDOW w AS (PARTITION BY video_id ORDER BY frame_no)),
cv_1 AS (SELECT *, {one} AS one, len(list_filter(range(1, {length + 1}), lambda i: greatest(abs(r[i] - pr[i]), abs(g[i] - pg[i]), abs(b[i] - pb[i])) * 100 < 2560)) AS equal FROM cv_p WHERE pr IS NOT NULL),
cv_2 AS (SELECT *, {two} AS two FROM cv_1),
cv_m AS (SELECT video_id, frame_no, j - i AS shift, i FROM cv_2, range(1, {length + 1}) x(i), range(1, {length + 1}) y(j)
  WHERE NOT one AND NOT two AND greatest(abs(pr[i] - r[j]), abs(pg[i] - g[j]), abs(pb[i] - b[j])) * 100 < 2560),
cv_r AS (SELECT video_id, frame_no, count(*) AS n FROM (SELECT *, i - row_number() OVER (PARTITION BY video_id, frame_no, shift ORDER BY i) AS island FROM cv_m) GROUP BY video_id, frame_no, shift, island),
cv_s AS (SELECT video_id, frame_no, max(n) AS run FROM cv_r GROUP BY ALL),
cv AS (SELECT c.video_id, c.frame_no, NOT one AND NOT two AND {'NOT ' + run + f' >= {run_min} * {length}' if 3 in stages else 'true'} AS is_cut,
  (CASE WHEN one THEN 1 WHEN two THEN 2 ELSE {last} END)::INT AS stage,
  (CASE WHEN one THEN 0 WHEN two OR {3 not in stages} THEN {'equal' if 2 in stages else '0'} ELSE {run} END)::INT AS score
  FROM cv_2 c LEFT JOIN cv_s s ON c.video_id = s.video_id AND c.frame_no = s.frame_no)"""
    return sql if name == "cv" else re.sub(r"\bcv(?=_|\b)", name, sql)


def edge_changes(low: int = 120, high: int = 180) -> str:
    """er over sf: video_id, frame_no, ecr; edges dilated by one place."""
    share = lambda own, other: f"CASE WHEN list_sum({own}) = 0 THEN 0.0::DOUBLE ELSE 1 - list_sum(list_transform(range(1, 29), lambda i: {own}[i] * {other}[i]))::DOUBLE / list_sum({own})::DOUBLE END"
    return f"""
er_s AS (SELECT video_id, frame_no, list_transform(range(1, 29), lambda i: greatest(abs(r[i + 1] - r[i]), abs(g[i + 1] - g[i]), abs(b[i + 1] - b[i]))) AS s FROM sf),
er_e AS (SELECT video_id, frame_no, list_transform(range(1, 29), lambda i: (s[i] > {high} OR s[i] > {low} AND (i > 1 AND coalesce(s[i - 1], 0) > {high} OR coalesce(s[i + 1], 0) > {high}))::INT) AS e FROM er_s),
er_d AS (SELECT *, list_transform(range(1, 29), lambda i: greatest(CASE WHEN i > 1 THEN e[i - 1] ELSE 0 END, e[i], coalesce(e[i + 1], 0))) AS d FROM er_e),
er_p AS (SELECT *, lag(e) OVER w AS pe, lag(d) OVER w AS pd FROM er_d WINDOW w AS (PARTITION BY video_id ORDER BY frame_no)),
er AS (SELECT video_id, frame_no, greatest({share('e', 'pd')}, {share('pe', 'd')}) AS ecr FROM er_p WHERE pe IS NOT NULL)"""


def gradual(source: str, measure: str, start: float, cut: float, having: str) -> str:
    """First frames of runs of ``measure`` from ``start`` up and below ``cut``."""
    return f"""(SELECT video_id, min(frame_no)::INT AS frame_no FROM (SELECT *, frame_no - row_number() OVER (PARTITION BY video_id ORDER BY frame_no) AS island FROM {source}
  WHERE {measure} >= {start} AND {measure} < {cut}) GROUP BY video_id, island HAVING {having})"""


#: ef: events of a user in time.
EVENTS = f"""
ef AS (SELECT user_id AS video_id, event_id, ts, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id)::INT AS frame_no,
  {_byte('event_type', 0)} AS br, {_byte('event_type', 1)} AS bg, {_byte('event_type', 2)} AS bb,
  least(255, floor(value * 255 / 500))::INT AS fr, floor((props::JSON->>'k')::INT * 255 / 100)::INT AS fg, 0 AS fb FROM events)"""

#: lf: order lines of a supplier, quarters as shots.
LINES = """
lf_q AS (SELECT l_suppkey AS video_id, (year(l_shipdate) * 4 + quarter(l_shipdate))::INT AS q, l_shipdate, l_orderkey, l_linenumber,
  least(255, greatest(0, floor(l_quantity * 5)))::INT AS br, least(255, greatest(0, floor(round(l_discount * 100) * 25)))::INT AS bg,
  least(255, greatest(0, floor(round(l_tax * 100) * 30)))::INT AS bb, least(255, greatest(0, floor(l_extendedprice / 412)))::INT AS fr, 0 AS fg, 0 AS fb FROM lineitem),
lf AS (SELECT video_id, dense_rank() OVER (PARTITION BY video_id ORDER BY q)::INT AS shot_no,
  row_number() OVER (PARTITION BY video_id ORDER BY q, l_shipdate, l_orderkey, l_linenumber, br, bg, bb, fr)::INT AS frame_no, br, bg, bb, fr, fg, fb FROM lf_q)"""


def index(frames: str) -> str:
    """ix: one row a shot of ``frames`` with deviations from var_samp, rounded by the caller."""
    v = lambda cols: " + ".join(f"coalesce(var_samp({c}), 0)" for c in cols)
    return f"""
ix_v AS (SELECT video_id, shot_no, min(frame_no) AS start_frame, max(frame_no) AS end_frame, count(*) AS n_frames, {v(('br', 'bg', 'bb'))} AS var_ba, {v(('fr', 'fg', 'fb'))} AS var_oa FROM {frames} GROUP BY video_id, shot_no),
ix AS (SELECT *, sqrt(var_ba) AS sd_ba, sqrt(var_oa) AS sd_oa, sqrt(var_ba) - sqrt(var_oa) AS diff FROM ix_v)"""


def links(frames: str, nearest: int = 2, symmetric: bool = False) -> str:
    """ls (dense shots with lists) and lk (latest related earlier shot) over ``frames``."""
    near = "greatest(abs(a.br[t + 1] - b.br[t % len(b.br) + 1]), abs(a.bg[t + 1] - b.bg[t % len(b.br) + 1]), abs(a.bb[t + 1] - b.bb[t % len(b.br) + 1])) * 100 < 2560"
    hit = f"len(list_filter(range(0, len(a.br)), lambda t: {near})) > 0"
    if symmetric:
        hit = f"({hit} OR {re.sub(r'(?<![a-z])[ab](?=[.])', lambda m: 'ab'['ba'.index(m[0])], hit)})"
    return f"""
ls AS (SELECT video_id, shot_no, row_number() OVER (PARTITION BY video_id ORDER BY shot_no)::INT AS idx, br, bg, bb FROM
  (SELECT video_id, shot_no, list(br ORDER BY frame_no) AS br, list(bg ORDER BY frame_no) AS bg, list(bb ORDER BY frame_no) AS bb FROM {frames} GROUP BY ALL)),
rel AS (SELECT a.video_id, a.idx AS i, b.idx AS j FROM ls a JOIN ls b ON a.video_id = b.video_id AND b.idx < a.idx
  WHERE {hit}),
lk AS (SELECT l.video_id, l.idx, max(r.j) AS link FROM ls l LEFT JOIN rel r ON l.video_id = r.video_id AND l.idx = r.i AND r.j <= l.idx - {nearest} WHERE l.idx > 2 GROUP BY ALL)"""


def tree(frames: str, nearest: int = 2, absorb: bool = False, collapse: bool = False) -> str:
    """tp: video_id, idx, path, by a recursive fold; needs WITH RECURSIVE."""
    p, q = "f.paths[f.i - 1]", "f.paths[l.link]"
    merged = f"x[-1] = {p}[-1] OR x[-1] = {q}[-1]"
    if absorb:
        merged = "list_contains(list_transform(f.paths[l.link:f.i - 1], lambda y: y[-1]), x[-1])"
    path = "list_append(paths[k], fresh)"
    if collapse:
        path = f"CASE WHEN len(list_distinct(list_transform(paths, lambda y: y[-1]))) = 1 AND paths[1][-1] > n THEN paths[k] ELSE {path} END"
    shared = f"list_filter({p}[2:], lambda v: list_contains({q}[2:], v))"
    return f"""
{links(frames, nearest)},
tf AS (
  SELECT video_id, max(idx)::INT AS n, 3 AS i, list_transform(range(1, max(idx) + 1), lambda k: [k::INT]) AS paths, (max(idx) + 1)::INT AS fresh FROM ls GROUP BY video_id
  UNION ALL
  SELECT f.video_id, f.n, f.i + 1,
    CASE WHEN l.link IS NULL THEN list_transform(f.paths, lambda x, k: CASE WHEN k = f.i THEN [f.i, f.fresh] ELSE x END)
      WHEN len({p}) = 1 AND len({q}) = 1 THEN list_transform(f.paths, lambda x, k: CASE WHEN k >= l.link AND k <= f.i THEN list_append(x, f.fresh) ELSE x END)
      WHEN len({shared}) > 0 THEN list_transform(f.paths, lambda x, k: CASE WHEN k = f.i THEN list_concat([f.i], {p}[list_position({p}, {shared}[1]):]) ELSE x END)
      ELSE list_transform(list_transform(f.paths, lambda x, k: CASE WHEN k = f.i THEN [f.i, {p}[-1]] ELSE x END), lambda x: CASE WHEN {merged} THEN list_append(x, f.fresh) ELSE x END)
    END,
    f.fresh + (CASE WHEN l.link IS NOT NULL AND NOT (len({p}) = 1 AND len({q}) = 1) AND len({shared}) > 0 THEN 0 ELSE 1 END)
  FROM tf f JOIN lk l ON l.video_id = f.video_id AND l.idx = f.i
),
tp AS (SELECT video_id, k::INT AS idx, {path} AS path FROM (SELECT video_id, n, paths, fresh, unnest(range(1, n + 1)) AS k FROM tf WHERE i > n OR n < 3 AND i = 3))"""


def runs(frames: str) -> str:
    """rp: representative of each shot by longest run; columns video_id, idx, rep_frame, strength."""
    return f"""
rn AS (SELECT video_id, shot_no, br, bg, bb, min(frame_no) AS frame_no, count(*) AS strength FROM
  (SELECT *, row_number() OVER (PARTITION BY video_id, shot_no ORDER BY frame_no) - row_number() OVER (PARTITION BY video_id, shot_no, br, bg, bb ORDER BY frame_no) AS island FROM {frames})
  GROUP BY video_id, shot_no, br, bg, bb, island),
rp AS (SELECT video_id, dense_rank() OVER (PARTITION BY video_id ORDER BY shot_no)::INT AS idx, shot_no, frame_no AS rep_frame, strength FROM rn
  QUALIFY row_number() OVER (PARTITION BY video_id, shot_no ORDER BY strength DESC, frame_no) = 1)"""


NODES = """
st AS (SELECT t.video_id, t.idx, rep_frame, strength, unnest(path) AS node_id, generate_subscripts(path, 1) - 1 AS level, path FROM tp t JOIN rp r ON t.video_id = r.video_id AND t.idx = r.idx),
nd AS (SELECT video_id, node_id::INT AS node_id, level::INT AS level, idx AS name_shot, rep_frame, path[level + 2]::INT AS parent_id FROM st
  QUALIFY row_number() OVER (PARTITION BY video_id, node_id ORDER BY strength DESC, idx) = 1),
nz AS (SELECT video_id, node_id::INT AS node_id, min(idx) AS first_shot, max(idx) AS last_shot, count(*) AS n_shots FROM st GROUP BY ALL)"""
