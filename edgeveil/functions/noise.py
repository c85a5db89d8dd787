"""Noise keyed by hashes: a draw depends on seed, stream and keys only, so runs can be replayed.

Frames that noise is drawn for have a column `seed`, one value per run, so that many runs
are rows of one job. A deployment would give every vertex a secret seed of its own.
"""

from __future__ import annotations

from dataclasses import dataclass
from zlib import crc32

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

DIGITS = 32


@dataclass(frozen=True)
class Noise:
    """kind `md5` replays in any SQL engine; `xxhash64` is the fast one; `rand` is not keyed and does not replay. seed: one, or several runs."""

    seed: int | tuple[int, ...] = 1
    kind: str = "md5"

    def __post_init__(self):
        if self.kind not in ("md5", "xxhash64", "rand"):
            raise ValueError(self.kind)

    @property
    def seeds(self) -> tuple[int, ...]:
        return (self.seed,) if isinstance(self.seed, int) else tuple(self.seed)

    def runs(self, spark: SparkSession) -> DataFrame:
        """seed: a row per run."""
        return spark.createDataFrame([(s,) for s in self.seeds], "seed long")

    def uniform(self, stream: str, *keys: Column, seed: Column | None = None) -> Column:
        """In (0, 1), with 52 bits."""
        seed = F.col("seed") if seed is None else seed
        if self.kind == "md5":
            text = F.concat_ws("|", seed.cast("string"), F.lit(stream), *[k.cast("string") for k in keys])
            draw = F.conv(F.substring(F.md5(text.cast("binary")), 1, 13), 16, 10).cast("double")
        elif self.kind == "rand":
            return F.rand(self.seeds[0] * 31 + crc32(stream.encode()))
        else:
            draw = F.shiftrightunsigned(F.xxhash64(seed.cast("long"), F.lit(stream), *keys), 12).cast("double")
        return (draw + 0.5) / F.lit(float(1 << 52))

    def laplace(self, scale: float, stream: str, *keys: Column) -> Column:
        u = self.uniform(stream, *keys) - 0.5
        return -scale * F.signum(u) * F.log(1 - 2 * F.abs(u))

    def flip_word(self, rate: float, stream: str, u: Column, blk: Column) -> Column:
        """64 bits, each set with chance `rate`."""
        if self.kind != "xxhash64":
            bit = lambda i: F.when(self.uniform(stream, u, blk * 64 + i) < rate, F.call_function("shiftleft", F.expr("1L"), i)).otherwise(F.expr("0L"))
            if self.kind == "rand":  # a random draw may not stand inside a lambda
                return F.expr("0L").bitwiseOR(sum((F.when(F.rand(self.seeds[0] * 64 + i) < rate, F.expr(f"shiftleft(1L, {i})")).otherwise(F.expr("0L")) for i in range(63)), F.expr("0L"))).bitwiseOR(F.when(F.rand(self.seeds[0] * 64 + 63) < rate, F.expr("shiftleft(1L, 63)")).otherwise(F.expr("0L")))
            return F.aggregate(F.sequence(F.lit(0), F.lit(63)), F.expr("0L"), lambda word, i: word.bitwiseOR(bit(i)))
        # binary digits of the rate from the lowest up: or with a uniform word for 1, and for 0
        word, digits = F.lit(0).cast("long"), round(rate * (1 << DIGITS))
        for i in range(DIGITS):
            w = F.xxhash64(F.col("seed").cast("long"), F.lit(stream), u, blk, F.lit(i))
            word = word.bitwiseOR(w) if digits >> i & 1 else word.bitwiseAND(w)
        return word
