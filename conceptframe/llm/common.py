"""What the corpus operators share: table access, row carrying, the learning split."""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Words of the contracts: maximal runs of anything but these six white-space characters.
WORD = re.compile(r"[^ \t-\r]+")
#: Name of the struct that carries a stage's whole input row past an operator's own columns.
ROW = "__row"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def held_out(doc_id: Column) -> Column:
    """True where crc32 of the id as text leaves 1 modulo 3; false for a null id."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 3 == 1, F.lit(False))


def learnable(doc_id: Column) -> Column:
    """Rows that may be learned from: the id is known and not held out."""
    return doc_id.isNotNull() & ~held_out(doc_id)


def hash_share(df: DataFrame, key: str, total: int, bound: int) -> DataFrame:
    """A deterministic share of df by a hash of key, about `bound` rows if it has more than that."""
    if total <= bound:
        return df
    cut = int(bound / total * (1 << 30))
    return df.where(F.pmod(F.xxhash64(key, F.lit(17)), F.lit(1 << 30)) < cut)


def carry(docs: DataFrame, *columns: str) -> DataFrame:
    """docs as one struct column ROW beside copies of the named columns, so that an operator's
    column names can't clash with any that docs brings along."""
    return docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias(ROW), *columns)


def uncarry(df: DataFrame) -> DataFrame:
    return df.select(f"{ROW}.*")
