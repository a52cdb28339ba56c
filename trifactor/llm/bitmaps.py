"""A bitmap over 64-bit names, of a fixed size: tells tasks cheaply which names may be wanted."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

BITS = 23


class Wanted:
    """2**BITS flags over the low bits of names; answers "perhaps" or "no"."""

    def __init__(self, flags: bytes) -> None:
        self.flags = flags

    def __contains__(self, name: int) -> bool:
        slot = name % (1 << BITS)
        return bool(self.flags[slot >> 3] >> (slot & 7) & 1)

    def holds(self, names: np.ndarray) -> np.ndarray:
        """The answer for each of many names."""
        slot = names.view(np.uint64) & np.uint64((1 << BITS) - 1)
        return (np.frombuffer(self.flags, np.uint8)[(slot >> np.uint64(3)).astype(np.int64)] >> (slot & np.uint64(7)).astype(np.uint8) & 1).astype(bool)


def wanted(names: DataFrame) -> Wanted:
    """From a DataFrame of one long column; 2**(BITS - 15) rows of 4 KB at most reach the driver."""
    slot = F.pmod(F.col(names.columns[0]), F.lit(1 << BITS)) + 1
    maps = names.select(slot.alias("s")).groupBy(F.expr("bitmap_bucket_number(s)").alias("part")).agg(F.expr("bitmap_construct_agg(bitmap_bit_position(s))").alias("bits")).collect()
    flags = np.zeros((1 << (BITS - 15), 4096), np.uint8)
    for r in maps:
        flags[r["part"] - 1] = np.frombuffer(bytes(r["bits"]), np.uint8)
    return Wanted(flags.tobytes())
