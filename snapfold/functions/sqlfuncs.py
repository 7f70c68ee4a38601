"""Functions for SQL users: Catalyst inlines them, so nothing runs row by row in Python. One table function cuts text into content-defined chunks."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

FUNCTIONS = {
    "home_of(fp STRING, p INT)": ("INT", "CAST(CAST(conv(substring(fp, 1, 8), 16, 10) AS BIGINT) % p AS INT)"),
    "slot_of(fp STRING, q INT)": ("INT", "CAST(CAST(conv(substring(fp, 9, 8), 16, 10) AS BIGINT) % q AS INT)"),
    "bloom_bit(fp STRING, i INT, z BIGINT)": ("BIGINT", "(CAST(conv(substring(fp, 1, 8), 16, 10) AS BIGINT) + i * CAST(conv(substring(fp, 9, 8), 16, 10) AS BIGINT)) % z"),
    "false_rate(z DOUBLE, j DOUBLE, total DOUBLE)": ("DOUBLE", "pow(1 - pow(1 - 1 / z, j * total), j)"),
}


@udtf(returnType="chunk_no int, start bigint, piece binary")
class ChunkText:
    """chunk_text(text): content-defined chunks, callable from SQL with LATERAL."""

    def eval(self, text: str):
        import numpy as np

        from snapfold.operators.dedup import boundaries

        data, begin = (text or "").encode(), 0
        for k, end in enumerate(boundaries(np.frombuffer(data, np.uint8), 256, 1024, 4096)):
            yield k, begin, data[begin:end]
            begin = end


def register(spark: SparkSession) -> None:
    for signature, (kind, body) in FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {signature} RETURNS {kind} RETURN {body}")
    spark.udtf.register("chunk_text", ChunkText)
