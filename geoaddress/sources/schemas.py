"""Explicit schemas of the inputs; nothing is inferred on the hot path."""

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

_n = {"L": T.LongType(), "I": T.IntegerType(), "S": T.StringType(), "D": T.DoubleType(), "T": T.TimestampNTZType()}


def _schema(text: str) -> T.StructType:
    return T.StructType([T.StructField(name, _n[kind]) for name, kind in (x.split(":") for x in text.split())])


TABLES: dict[str, T.StructType] = {
    "region": _schema("r_regionkey:I r_name:S"),
    "nation": _schema("n_nationkey:I n_name:S n_regionkey:I"),
    "customer": _schema("c_custkey:L c_name:S c_nationkey:I c_acctbal:D c_mktsegment:S"),
    "supplier": _schema("s_suppkey:L s_name:S s_nationkey:I s_acctbal:D"),
    "part": _schema("p_partkey:L p_name:S p_brand:S p_type:S p_size:I p_retailprice:D"),
    "orders": _schema("o_orderkey:L o_custkey:L o_orderstatus:S o_totalprice:D o_orderdate:T o_orderpriority:S"),
    "lineitem": _schema(
        "l_orderkey:L l_partkey:L l_suppkey:L l_linenumber:I l_quantity:D l_extendedprice:D l_discount:D l_tax:D l_returnflag:S l_linestatus:S l_shipdate:T"
    ),
    "events": _schema("event_id:L ts:T user_id:L event_type:S value:D props:S"),
    "documents": _schema("doc_id:L text:S lang:S source:S n_chars:L"),
    "benchmark": _schema("item_id:L text:S"),
    "pages": _schema("page_id:L url:S html:S"),
    "labels": _schema("doc_id:L quality:I toxic:I"),
    "conversations": _schema("conv_id:L turn:L role:S text:S"),
    "embeddings": T.StructType([T.StructField("vec_id", T.LongType()), T.StructField("embedding", T.ArrayType(T.FloatType())), T.StructField("label", T.IntegerType())]),
}

#: The engine's own tables.
REPORTS = _schema("event_id:L order_id:L courier_id:L addr_id:L rep_us:L rep_lat_e6:L rep_lng_e6:L note:S props:S")
TRACKS = _schema("courier_id:L t_us:L lat_e6:L lng_e6:L")
WAYBILLS = _schema("order_id:L addr_id:L courier_id:L station_id:L status:S order_us:L")
ADDRESSES = _schema("addr_id:L text:S")
BOOK = _schema("addr_id:L lat_e6:L lng_e6:L source:S n_points:L")


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table with its schema, checked on read by the parquet reader's types."""
    return spark.read.schema(TABLES[name]).parquet(f"{sf_dir}/{name}.parquet")


def read_lines(spark: SparkSession, path: str, schema: T.StructType, kind: str = "csv", **options) -> DataFrame:
    """csv or json with an explicit schema; malformed rows are kept with their text in ``_corrupt_record``."""
    wide = T.StructType([*schema.fields, T.StructField("_corrupt_record", T.StringType())])
    reader = spark.read.schema(wide).option("mode", "PERMISSIVE").option("columnNameOfCorruptRecord", "_corrupt_record").options(**options)
    return reader.format(kind).load(path)
