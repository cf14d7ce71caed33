"""Fixed schemas. Pitches, onsets and counts are integers throughout, so results do not depend on summation order."""

from pyspark.sql import types as T

INTS = T.ArrayType(T.IntegerType())
NOTE = T.StructType().add("piece_id", "long").add("onset", "integer").add("dur", "integer").add("pitch", "integer").add("voice", "long")
FRAME = T.StructType().add("piece_id", "long").add("frame", "integer").add("value", "double")
LINE = T.StructType().add("piece_id", "long").add("line", INTS)
SEGMENT = T.StructType().add("piece_id", "long").add("off", "integer").add("seg", INTS)
SEGDICT = T.StructType().add("seg", INTS).add("weight", "long")
CODEBOOK = T.StructType().add("cid", "integer").add("centre", T.ArrayType(T.DoubleType())).add("weight", "long")
POSTING = T.StructType().add("cid", "integer").add("piece_id", "long").add("n", "integer")
PIECE_STAT = T.StructType().add("piece_id", "long").add("n_beats", "integer").add("n_segments", "integer")
QUERY = T.StructType().add("query_id", "long").add("version", "integer").add("line", INTS).add("truth_id", "long")
ANSWER = T.StructType().add("query_id", "long").add("rank", "integer").add("piece_id", "long").add("score", "long")
