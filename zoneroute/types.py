"""Schemas, packed labels and checks. All weights are BIGINT, so every prune test is exact."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import BooleanType, IntegerType, LongType, StringType, StructField, StructType

LABEL_BITS = 31
LABEL_MASK = (1 << LABEL_BITS) - 1


def _schema(**fields) -> StructType:
    return StructType([StructField(name, kind, False) for name, kind in fields.items()])


ARCS = _schema(u=LongType(), v=LongType(), w=LongType(), is_pref=BooleanType(), x=LongType())
NODES = _schema(node=LongType(), gx=LongType(), gy=LongType())
ZONES = _schema(node=LongType(), zone_id=LongType(), role=StringType())
QUERIES = _schema(qid=LongType(), s=LongType(), t=LongType(), eps_pm=IntegerType())


def pack(first: Column, second: Column) -> Column:
    """Two costs below 2**31 as one BIGINT with the same lexicographic order; packed costs add up like pairs."""
    return F.shiftleft(first, LABEL_BITS) + second


def first_of(packed: Column) -> Column:
    return F.shiftright(packed, LABEL_BITS)


def second_of(packed: Column) -> Column:
    return packed.bitwiseAND(F.lit(LABEL_MASK))


def packed_sum(packed: Column, first: Column, second: Column) -> Column:
    """packed + pack(first, second); a second cost that would run over into the first one is an error."""
    over = second_of(packed) + second > F.lit(LABEL_MASK)
    message = F.lit(f"a path's cost exceeds {LABEL_MASK}: scale the weights down")
    return F.when(over, F.raise_error(message).cast("long")).otherwise(packed + pack(first, second))


def assert_schema(df: DataFrame, schema: StructType) -> DataFrame:
    """Fails unless the columns are there with their types; further columns may follow."""
    have = {f.name: f.dataType for f in df.schema}
    wrong = [f.name for f in schema if have.get(f.name) != f.dataType]
    if wrong:
        raise TypeError(f"columns missing or of another type: {', '.join(wrong)}")
    return df
