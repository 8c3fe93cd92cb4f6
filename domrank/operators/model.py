"""The uncertain table: objects as instances with probabilities."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.geometry import cols

#: Decimals to which scores are compared and ranked.
DECIMALS = 6

def uncertain_schema(d: int, key: T.DataType | None = None) -> T.StructType:
    """Schema of an instance table of ``d`` attributes."""
    return T.StructType([T.StructField("object_id", key or T.LongType()), T.StructField("inst_no", T.IntegerType()), *[T.StructField(c, T.DoubleType()) for c in cols("a", d)], T.StructField("p", T.DoubleType())])


def uncertain(df: DataFrame, object_id: Column | str, attrs: list[Column | str], weight: Column | str | None = None, order_by: list[str] | None = None, on_null: str = "drop") -> DataFrame:
    """Rows of ``df`` as instances (object_id, inst_no, a1..ad, p) of the objects they belong to.

    Probabilities are equal within an object, or in proportion to ``weight``. Instances are numbered
    by ``order_by``, or by all attributes. Rows with a null or NaN attribute are dropped, or raise
    when ``on_null='error'``.
    """
    as_col = lambda c: F.col(c) if isinstance(c, str) else c
    d = len(attrs)
    rows = df.select(as_col(object_id).alias("object_id"), *[as_col(c).cast("double").alias(n) for c, n in zip(attrs, cols("a", d))], (F.lit(1.0) if weight is None else as_col(weight).cast("double")).alias("w"), *(order_by or []))
    bad = F.col("object_id").isNull()
    for n in cols("a", d):
        bad = bad | F.col(n).isNull() | F.isnan(n)
    if on_null == "error":
        rows = rows.withColumn("object_id", F.when(~bad, F.col("object_id")).otherwise(F.raise_error(F.lit("null or NaN attribute")).cast(rows.schema["object_id"].dataType)))
    else:
        rows = rows.where(~bad)
    own = Window.partitionBy("object_id")
    numbered = own.orderBy(*(order_by or []), *cols("a", d), "w")
    return rows.select("object_id", F.row_number().over(numbered).alias("inst_no"), *cols("a", d), (F.col("w") / F.sum("w").over(own)).alias("p"))


def validate(instances: DataFrame, allow_absent: bool = False, eps: float = 1e-9) -> DataFrame:
    """Objects that break the model: object_id, total, problem."""
    d = sum(c[:1] == "a" and c[1:].isdigit() for c in instances.columns)
    wrong = F.lit(False)
    for n in cols("a", d):
        wrong = wrong | F.col(n).isNull() | F.isnan(n)
    p_bad = F.col("p").isNull() | F.isnan("p") | (F.col("p") <= 0) | (F.col("p") > 1 + eps)
    g = instances.groupBy("object_id").agg(F.sum("p").alias("total"), F.count_if(wrong).alias("bad_attr"), F.count_if(p_bad).alias("bad_p"))
    off = F.col("total") > 1 + eps if allow_absent else F.abs(F.col("total") - 1) > eps
    problem = F.when(F.col("bad_attr") > 0, "attribute").when(F.col("bad_p") > 0, "probability").when(F.coalesce(off, F.lit(True)), "total")
    return g.select("object_id", "total", problem.alias("problem")).where("problem is not null")


def dimensions(instances: DataFrame) -> int:
    """Number of attribute columns."""
    return sum(c[:1] == "a" and c[1:].isdigit() for c in instances.columns)
