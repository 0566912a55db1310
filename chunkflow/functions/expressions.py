"""Catalyst expressions: a window hash from built-ins, and the size rule as a fold."""

from __future__ import annotations

import zlib

from pyspark.sql import Column
from pyspark.sql import functions as F


def cdc_hash(payload: Column, end: Column, window: int) -> Column:
    """Raw CRC-32 of the window that ends at byte ``end``: the built-in's initial value and final complement cancel against a constant."""
    return F.crc32(F.substring(payload, (end - window + 1).cast("int"), F.lit(window))).bitwiseXOR(F.lit(zlib.crc32(bytes(window))).cast("long"))


def select_cuts_expr(cands: Column | str, n: Column | str, least: int, most: int) -> Column:
    """Cut ends of one stream from its sorted candidates.

    From the last candidate cut p, the next one is the first x with ((x - p - 1) mod max) + 1 >= min; forced cuts p + max, p + 2 max, .. lie between.
    So the fold visits candidates alone; forced cuts are written as arithmetic sequences."""
    name = lambda c: c if isinstance(c, str) else None
    cands, n = (F.col(c) if name(c) else c for c in (cands, n))
    zero = F.struct(F.lit(0).cast("long").alias("p"), F.array().cast("array<bigint>").alias("cuts"))

    def forced(p: Column, to: Column) -> Column:
        last = p + F.floor((to - p - 1) / most).cast("long") * most
        return F.when(last > p, F.sequence(p + most, last, F.lit(most).cast("long"))).otherwise(F.array().cast("array<bigint>"))

    def step(acc: Column, x: Column) -> Column:
        ok = (x > acc["p"]) & (F.pmod(x - acc["p"] - 1, F.lit(most).cast("long")) + 1 >= least)
        cut = F.struct(x.alias("p"), F.concat(acc["cuts"], forced(acc["p"], x), F.array(x)).alias("cuts"))
        return F.when(ok, cut).otherwise(acc)

    def finish(acc: Column) -> Column:
        tail = F.when(n > acc["p"], F.concat(forced(acc["p"], n), F.array(n))).otherwise(F.array().cast("array<bigint>"))
        return F.concat(acc["cuts"], tail)

    return F.aggregate(cands, zero, step, finish)
