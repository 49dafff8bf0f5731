"""Column layouts of derivation graphs and of what is computed from them."""

from pyspark.sql.types import ArrayType, DoubleType, IntegerType, LongType, StringType, StructField, StructType


def _fields(text: str) -> StructType:
    kinds = {"string": StringType(), "long": LongType(), "int": IntegerType(), "double": DoubleType(), "doubles": ArrayType(DoubleType()), "longs": ArrayType(LongType())}
    return StructType([StructField(n, kinds[k]) for n, k in (x.split(":") for x in text.split())])


#: A step is an operator with its one output; ``level`` is the longest way from a root, ``missing`` what the step does
#: when an operand is excluded: drop it (``neutral``) or vanish (``annihilate``).
STEP = _fields("graph_id:string op_id:long op:string params:doubles out_vid:long level:int missing:string")
#: An operand edge; ``coef`` weights it in affine steps, ``grp`` numbers the product it belongs to in sums of products.
OPERAND = _fields("graph_id:string eid:long op_id:long out_vid:long src:long pos:int grp:int coef:double level:int")
VERTEX = _fields("graph_id:string vid:long sub:string name:string value:double level:int")
VALUE = _fields("graph_id:string instance_id:long vid:long value:double")
SAMPLE = _fields("graph_id:string sample_id:long vid:long value:double")
EXPL = _fields("graph_id:string out_vid:long method:string vid:long name:string score:double score_norm:double rank:int")
RUNLOG = StructType([*_fields("run_id:string phase:string round:int metric:string value:double").fields])
