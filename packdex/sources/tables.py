"""The given tables, pruned to what is asked for, and fixed schemas of the index tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.types import BinaryType, IntegerType, LongType, StringType, StructField, StructType


def read(spark: SparkSession, sf_dir: str, name: str, *cols: str) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*cols) if cols else df


def _schema(**fields) -> StructType:
    return StructType([StructField(n, t) for n, t in fields.items()])


_L, _I, _S, _B = LongType(), IntegerType(), StringType(), BinaryType()

ENTRIES = _schema(term=_S, seg=_I, n_post=_L, n_occ=_L, first_rec=_L, last_rec=_L, code=_S, param=_L, nbits=_L, freq_bits=_L, pos_code=_S, pos_param=_L, pos_bits=_L, p_rec=_B, p_freq=_B, p_pos=_B)
VOCABULARY = _schema(term=_S, f_t=_L, cf=_L, entry_bytes=_L)
SCHEMAS = {"entries": ENTRIES, "vocabulary": VOCABULARY}
