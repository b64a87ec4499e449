"""Key hashing: any key type to a number whose top bits are uniform."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

HASH = "_ss_h"
#: Width in bits of each family's hash.
WIDTH = {"xx": 64, "portable": 60, "identity": 64, "named": 64}


def _reject_maps(kind: T.DataType, name: str) -> None:
    if isinstance(kind, T.MapType):
        raise TypeError(f"{name}: a map can't be a key; use array_sort(map_entries(...))")
    if isinstance(kind, T.ArrayType):
        _reject_maps(kind.elementType, name)
    if isinstance(kind, T.StructType):
        for f in kind.fields:
            _reject_maps(f.dataType, f"{name}.{f.name}")


def validate_keys(df: DataFrame, keys: list[str]) -> None:
    """Keys exist, aren't maps, and no column uses the engine's prefix."""
    if not keys:
        raise ValueError("at least one key column is needed")
    for k in keys:
        _reject_maps(df.schema[k].dataType, k)
    if clash := [c for c in df.columns if c.startswith("_ss_")]:
        raise ValueError(f"columns {clash} use the engine's prefix _ss_")


def hash_inputs(kind: T.DataType, col: Column) -> list[Column]:
    """What to hash so that nulls count: the hash functions skip them."""
    if isinstance(kind, T.StructType):
        return [col.isNull(), *(x for f in kind.fields for x in hash_inputs(f.dataType, col.getField(f.name)))]
    if isinstance(kind, T.ArrayType):
        # Element by element: a null inside an array has its place.
        return [F.size(col), F.transform(col, lambda x: F.xxhash64(*hash_inputs(kind.elementType, x)))]
    return [col.isNull(), col]


def h60(text: Column) -> Column:
    """A 60-bit hash that SQL engines with md5 can repeat."""
    return F.conv(F.substring(F.md5(text), 1, 15), 16, 10).cast("bigint")


def portable_hash(cols: list[Column], seed: int) -> Column:
    """h60 of the seed and the keys as text; nulls are spelt, so they count."""
    return h60(F.concat_ws("|", F.lit(f"{seed}:"), *[F.coalesce(c.cast("string"), F.lit("\\N")) for c in cols]))


def key_hash(df: DataFrame, keys: list[str], family: str = "xx", seed: int = 0) -> Column:
    if family == "portable":
        return portable_hash([F.col(k) for k in keys], seed)
    if family == "identity":
        if len(keys) != 1:
            raise ValueError("identity hashing takes one integer key")
        return F.col(keys[0]).cast("bigint")
    return F.xxhash64(F.lit(seed), *(x for k in keys for x in hash_inputs(df.schema[k].dataType, F.col(k))))


def with_key_hash(df: DataFrame, keys: list[str], bits: int = 64, family: str = "xx", seed: int = 0) -> DataFrame:
    """Adds ``_ss_h`` (and ``_ss_h2``, an independent second word, for 128 bits)."""
    validate_keys(df, keys)
    out = df.withColumn(HASH, key_hash(df, keys, family, seed))
    return out.withColumn("_ss_h2", key_hash(df, keys, "xx", seed + 0x5BD1E995)) if bits == 128 else out


def range_index(h: Column, bits: int, width: int = 64) -> Column:
    """The top ``bits`` of a hash of ``width`` bits: which of 2^bits equal ranges it falls in."""
    return F.shiftrightunsigned(h, width - bits).cast("int") if bits else F.lit(0)


def unit(text: Column) -> Column:
    """A number in [0, 1) from h60."""
    return h60(text) / F.lit(float(1 << 60))
