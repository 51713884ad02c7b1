"""Inputs: Parquet with a fixed schema, other formats, in-memory lists, views."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

_L, _I, _S, _D, _N = T.LongType(), T.IntegerType(), T.StringType(), T.DoubleType(), T.TimestampNTZType()
_FIELDS = {
    "documents": (("doc_id", _L), ("text", _S), ("lang", _S), ("source", _S), ("n_chars", _L)),
    "lineitem": (
        ("l_orderkey", _L), ("l_partkey", _L), ("l_suppkey", _L), ("l_linenumber", _I), ("l_quantity", _D), ("l_extendedprice", _D),
        ("l_discount", _D), ("l_tax", _D), ("l_returnflag", _S), ("l_linestatus", _S), ("l_shipdate", _N),
    ),
    "events": (("event_id", _L), ("ts", _N), ("user_id", _L), ("event_type", _S), ("value", _D), ("props", _S)),
    "orders": (("o_orderkey", _L), ("o_custkey", _L), ("o_orderstatus", _S), ("o_totalprice", _D), ("o_orderdate", _N), ("o_orderpriority", _S)),
    "customer": (("c_custkey", _L), ("c_name", _S), ("c_nationkey", _I), ("c_acctbal", _D), ("c_mktsegment", _S)),
    "supplier": (("s_suppkey", _L), ("s_name", _S), ("s_nationkey", _I), ("s_acctbal", _D)),
    "part": (("p_partkey", _L), ("p_name", _S), ("p_brand", _S), ("p_type", _S), ("p_size", _I), ("p_retailprice", _D)),
    "nation": (("n_nationkey", _I), ("n_name", _S), ("n_regionkey", _I)),
    "region": (("r_regionkey", _I), ("r_name", _S)),
    "pages": (("page_id", _L), ("url", _S), ("html", _S)),
    "conversations": (("conv_id", _L), ("turn", _L), ("role", _S), ("text", _S)),
    "benchmark": (("item_id", _L), ("text", _S)),
    "labels": (("doc_id", _L), ("quality", _I), ("toxic", _I)),
    "embeddings": (("vec_id", _L), ("embedding", T.ArrayType(T.FloatType())), ("label", _I)),
}


def schema_of(name: str) -> T.StructType:
    return T.StructType([T.StructField(c, t) for c, t in _FIELDS[name]])


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table as stored; its footer's types rule."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read(spark: SparkSession, path: str, fmt: str = "parquet", schema: T.StructType | None = None, **options) -> DataFrame:
    """Parquet, ORC, JSON, CSV or text; formats without types want a schema, none is inferred."""
    if fmt in ("json", "csv") and schema is None:
        raise ValueError(f"{fmt} needs a schema")
    reader = spark.read.format(fmt).options(**options)
    return (reader.schema(schema) if schema is not None else reader).load(path)


def rows(spark: SparkSession, values: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(values, schema)


def views(spark: SparkSession, sf_dir: str, names: tuple[str, ...] = tuple(_FIELDS)) -> None:
    for name in names:
        table(spark, sf_dir, name).createOrReplaceTempView(name)
