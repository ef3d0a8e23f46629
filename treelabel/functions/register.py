"""The label algebra in SQL: tl_encode, tl_decode, tl_parent, tl_bound, tl_level, tl_dotted and the table functions tl_ancestors and tl_shred."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from .codes import WIDE_STEP
from .label import decode_batch


def register(spark: SparkSession) -> None:
    """SQL functions where SQL can express them; parsing labels runs on Arrow batches."""
    code = WIDE_STEP

    def parse(labels: pa.Array) -> pa.Array:
        return pa.array(decode_batch(labels.to_pylist(), code), pa.list_(pa.int64()))

    spark.udf.register("tl_decode", F.arrow_udf(parse, "array<bigint>"))
    component = "CASE " + " ".join(f"WHEN x BETWEEN {r.low} AND {r.high} THEN concat('{r.prefix}', {f"lpad(bin(x - {r.low}L), {r.width}, '0')" if r.width else "''"})" for r in code.rows)
    octet = "lpad(conv(rpad(substr(b, i * 8 + 1, 8), 8, '0'), 2, 16), 2, '0')"
    sql = {
        "tl_bits(o ARRAY<BIGINT>) RETURNS STRING": f"array_join(transform(o, x -> {component} ELSE raise_error(concat('ordinal outside {code.name}: ', string(x))) END), '')",
        "tl_pack(b STRING) RETURNS BINARY": f"unhex(if(b = '', '', array_join(transform(sequence(0, int((length(b) - 1) DIV 8)), i -> {octet}), '')))",
        "tl_encode(o ARRAY<BIGINT>) RETURNS BINARY": "tl_pack(tl_bits(o))",
        "tl_level(o ARRAY<BIGINT>) RETURNS INT": "size(filter(o, x -> x % 2 <> 0))",
        "tl_carets(o ARRAY<BIGINT>) RETURNS INT": "size(filter(o, x -> x % 2 = 0))",
        "tl_dotted(o ARRAY<BIGINT>) RETURNS STRING": "array_join(transform(o, x -> string(x)), '.')",
        "tl_bound(o ARRAY<BIGINT>) RETURNS ARRAY<BIGINT>": "concat(slice(o, 1, size(o) - 1), array(element_at(o, -1) + 1))",
        "tl_parent(o ARRAY<BIGINT>) RETURNS ARRAY<BIGINT>": "slice(o, 1, aggregate(sequence(1, size(o)), 0, (n, i) -> if(i < size(o) and element_at(o, i) % 2 <> 0, i, n)))",
    }
    for head, body in sql.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head} RETURN {body}")

    @udtf(returnType="ancestor array<bigint>, level int")
    class Ancestors:
        def eval(self, ords: list):
            for i, o in enumerate(ords[:-1] if ords else []):
                if o % 2:
                    yield ords[: i + 1], sum(1 for x in ords[: i + 1] if x % 2)

    @udtf(returnType="ords array<bigint>, tag string, node_type int, value string, level int")
    class Shred:
        def eval(self, text: str):
            from treelabel.sources.markup import shred

            yield from (tuple(r) for r in shred(text))

    spark.udtf.register("tl_ancestors", Ancestors)
    spark.udtf.register("tl_shred", Shred)
