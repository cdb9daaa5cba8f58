"""Schemas of the tables that pass between the operators."""

from pyspark.sql import types as T

SIGN = T.StructType([T.StructField(c, T.IntegerType()) for c in ("r", "g", "b")])

FRAMES = T.StructType(
    [
        T.StructField("video_id", T.LongType()),
        T.StructField("frame_no", T.IntegerType()),
        T.StructField("rows", T.IntegerType()),
        T.StructField("cols", T.IntegerType()),
        T.StructField("pix", T.ArrayType(T.IntegerType())),
    ]
)

FRAMES_SIG = T.StructType(
    [
        T.StructField("video_id", T.LongType()),
        T.StructField("frame_no", T.IntegerType()),
        T.StructField("sig", T.ArrayType(SIGN)),
        T.StructField("ba", SIGN),
        T.StructField("oa", SIGN),
    ]
)

SHOT_FRAMES = T.StructType(
    [
        T.StructField("video_id", T.LongType()),
        T.StructField("shot_no", T.IntegerType()),
        T.StructField("frame_no", T.IntegerType()),
        T.StructField("ba", SIGN),
        T.StructField("oa", SIGN),
    ]
)

SHOT_INDEX = T.StructType(
    [
        T.StructField("class", T.StringType()),
        T.StructField("video_id", T.LongType()),
        T.StructField("shot_no", T.IntegerType()),
        T.StructField("start_frame", T.IntegerType()),
        T.StructField("end_frame", T.IntegerType()),
        T.StructField("sd_ba", T.DoubleType()),
        T.StructField("sd_oa", T.DoubleType()),
        T.StructField("diff", T.DoubleType()),
    ]
)
