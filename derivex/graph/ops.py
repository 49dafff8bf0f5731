"""The open registry of step operators: forward value, partial derivative and exclusion rule as Column expressions."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

Agg = Callable[[], Column]


@dataclass(frozen=True)
class Op:
    """``forward`` aggregates the rows of a step's operands (columns value, coef, pos, params); ``partial`` is the derivative
    by one operand, on a row that also has ``out`` (the step's value), ``others`` (product of the step's or the product
    group's other operands) and ``n`` (operands); ``linear`` steps take differences alone."""

    name: str
    forward: Agg
    partial: Agg
    missing: str
    linear: bool = False
    granularity: str = "fine"


OPS: dict[str, Op] = {}


def register(op: Op) -> Op:
    OPS[op.name] = op
    return op


def _p(i: int) -> Column:
    return F.get(F.first("params"), F.lit(i))


def _v() -> Column:
    return F.first("value")


def _sigmoid(x: Column) -> Column:
    return 1 / (1 + F.exp(-x))


register(Op("Sum", lambda: F.sum("value"), lambda: F.lit(1.0), "neutral", True))
register(Op("Mul", lambda: F.product("value"), lambda: F.col("others"), "annihilate"))
register(Op("Inv", lambda: 1 / _v(), lambda: -1 / (F.col("value") * F.col("value")), "annihilate"))
register(Op("Exp", lambda: F.pow(_p(0), _v()), lambda: F.pow(F.get("params", F.lit(0)), F.col("value")) * F.log(F.get("params", F.lit(0))), "annihilate"))
register(Op("Scale", lambda: _p(0) * _v(), lambda: F.get("params", F.lit(0)), "annihilate", True))
register(Op("ReLU", lambda: F.greatest(_v(), F.lit(0.0)), lambda: F.when(F.col("value") > 0, 1.0).otherwise(0.0), "annihilate"))
register(Op("Sigmoid", lambda: _sigmoid(_v()), lambda: F.col("out") * (1 - F.col("out")), "annihilate"))
register(Op("NearestCentroid", lambda: F.min_by(F.col("pos").cast("double"), F.struct("value", "pos")), lambda: F.lit(0.0), "neutral"))
register(Op("Affine", lambda: F.sum(F.col("coef") * F.col("value")) + F.coalesce(_p(0), F.lit(0.0)), lambda: F.col("coef"), "neutral", True, "coarse"))
register(Op("Mean", lambda: F.avg("value"), lambda: 1 / F.col("n"), "neutral", False, "coarse"))
register(Op("Min", lambda: F.min("value"), lambda: F.when(F.col("value") == F.col("out"), 1.0).otherwise(0.0), "neutral", False, "coarse"))
register(Op("Max", lambda: F.max("value"), lambda: F.when(F.col("value") == F.col("out"), 1.0).otherwise(0.0), "neutral", False, "coarse"))
register(Op("SqDist", lambda: F.sum((F.col("value") - F.col("coef")) * (F.col("value") - F.col("coef"))), lambda: 2 * (F.col("value") - F.col("coef")), "neutral", False, "coarse"))
register(Op("Softmax", lambda: F.exp(F.max(F.when(F.col("pos") == 0, F.col("value")))) / F.sum(F.exp("value")),
            lambda: F.col("out") * (F.when(F.col("pos") == 0, 1.0).otherwise(0.0) - F.col("soft")), "neutral", False, "coarse"))
#: A sum of products: operands with one ``grp`` are multiplied (and by the group's coefficient), the products added.
register(Op("SumProd", lambda: F.sum("value"), lambda: F.col("coef") * F.col("others"), "neutral", False, "coarse"))


def forward() -> Column:
    """The step's value over its grouped operand rows, whatever its operator."""
    out = F.lit(None).cast("double")
    for op in OPS.values():
        out = F.when(F.first("op") == op.name, op.forward()).otherwise(out)
    return out


def partial() -> Column:
    out = F.lit(0.0)
    for op in OPS.values():
        out = F.when(F.col("op") == op.name, op.partial()).otherwise(out)
    return out


def linear_ops() -> list[str]:
    return [o.name for o in OPS.values() if o.linear]


def catalog(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([(o.name, o.missing, o.linear, o.granularity) for o in OPS.values()], "op string, missing string, linear boolean, granularity string")
