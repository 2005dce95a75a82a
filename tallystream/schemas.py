"""Row shapes that the operators take and give."""

from __future__ import annotations

from pyspark.sql import types as T

ITEM_STREAM = "seq long, item string"
BASKETS = "seq long, tid string, items array<string>"
ITEM_COUNTS = "item string, cnt long"
ITEMSET_COUNTS = "items array<string>, k int, cnt long"
SEGMENT_COUNTS = "seg long, n_seg long, items array<string>, cnt long"
RUN_REPORT = (
    "workload string, method string, s double, eps double, delta double, n long, true_size long, "
    "mined_size long, hits long, recall double, precision double, max_counters long, prunes long, bound double"
)

_T = {
    "int": T.IntegerType(),
    "long": T.LongType(),
    "str": T.StringType(),
    "double": T.DoubleType(),
    "ts": T.TimestampType(),
    "tsn": T.TimestampNTZType(),
    "floats": T.ArrayType(T.FloatType()),
}

#: Columns of the given tables.
TABLES = {
    "region": "r_regionkey int r_name str",
    "nation": "n_nationkey int n_name str n_regionkey int",
    "customer": "c_custkey long c_name str c_nationkey int c_acctbal double c_mktsegment str",
    "supplier": "s_suppkey long s_name str s_nationkey int s_acctbal double",
    "events": "event_id long ts tsn user_id long event_type str value double props str",
    "documents": "doc_id long text str lang str source str n_chars long",
    "benchmark": "item_id long text str",
    "labels": "doc_id long quality int toxic int",
    "conversations": "conv_id long turn long role str text str",
    "pages": "page_id long url str html str",
    "embeddings": "vec_id long embedding floats label int",
}


def struct_of(table: str) -> T.StructType:
    """Explicit schema of a table, for readers that must not infer one."""
    words = TABLES[table].split()
    return T.StructType([T.StructField(n, _T[k]) for n, k in zip(words[::2], words[1::2], strict=True)])
