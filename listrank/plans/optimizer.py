"""Two rounds or three: expected savings of the extra round, in closed form, for a handful of numbers per query."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .config import Config


def tail(n: int, least: int, p: float) -> float:
    """P(at least ``least`` of ``n`` independent events of probability ``p``)."""
    return sum(math.comb(n, i) * p**i * (1 - p) ** (n - i) for i in range(max(0, least), n + 1))


def column_probability(m: int, r: int, lf: float) -> float:
    """A column of m maps with load factor ``lf`` has at least r marks."""
    return tail(m, r, 1 / lf)


def cell_bits(n_buckets: int, kind: str = "bucket") -> int:
    """Bits for one position: a bucket number or 'empty', or one bit."""
    return 1 if kind == "bit" else math.ceil(math.log2(n_buckets + 1))


@dataclass(frozen=True)
class Savings:
    pairs_direct: float
    pairs_reduced: float
    bytes_direct: float
    bytes_maps: float
    bytes_reduced: float
    p_column: float

    @property
    def pays(self) -> bool:
        return self.bytes_reduced < self.bytes_direct


def estimate_savings(d: float, m: int, b: float, r: int, cfg: Config = Config(), mode: str = "paper") -> Savings:
    """Direct and reduced cost for d candidates a list, m lists and maps of b positions.

    'paper': a sent pair's column has r marks by chance; 'conditional': its own mark is certain, r - 1 others are needed.
    """
    lf = b / d if d else math.inf
    share = 1 / lf if lf else 1.0
    p = tail(m, r, min(1.0, share)) if mode == "paper" else tail(m - 1, r - 1, min(1.0, share))
    maps = m * b * cell_bits(cfg.n_buckets, cfg.map_kind) / 8
    return Savings(d * m, p * d * m, d * m * cfg.sizes.pair, maps, maps + p * d * m * cfg.sizes.pair, p)


def decisions(per_query: DataFrame, cfg: Config, mode: str = "paper") -> DataFrame:
    """``per_query`` (qid, m, d, b, r) with p_column, the costs of both ways and ``extra_round``.

    The tail of the binomial is summed over i = r..m by the recurrence of its terms, inside one expression.
    """
    p = F.least(F.lit(1.0), F.when(F.col("b") > 0, F.col("d") / F.col("b")).otherwise(1.0))
    n, least = (F.col("m"), F.col("r")) if mode == "paper" else (F.col("m") - 1, F.col("r") - 1)
    rows = per_query.withColumn("p", p).withColumn("n", n.cast("int")).withColumn("least", F.greatest(F.lit(0), least).cast("int"))
    start = F.struct(F.pow(1 - F.col("p"), F.col("n")).alias("term"), F.when(F.col("least") <= 0, F.pow(1 - F.col("p"), F.col("n"))).otherwise(0.0).alias("sum"))

    def step(a, i):
        now = a["term"] * (F.col("n") - i + 1) / i * F.col("p") / (1 - F.col("p"))
        return F.struct(now.alias("term"), (a["sum"] + F.when(i >= F.col("least"), now).otherwise(0.0)).alias("sum"))

    upper = F.when(F.col("p") >= 1, 1.0).when(F.col("n") < 1, F.when(F.col("least") <= 0, 1.0).otherwise(0.0)).otherwise(F.aggregate(F.sequence(F.lit(1), F.greatest(F.lit(1), F.col("n"))), start, step, lambda a: a["sum"]))
    rows = rows.withColumn("p_column", upper)
    direct = F.col("d") * F.col("m") * cfg.sizes.pair
    maps = F.col("m") * F.col("b") * F.lit(cell_bits(cfg.n_buckets, cfg.map_kind)) / 8
    reduced = maps + F.col("p_column") * F.col("d") * F.col("m") * cfg.sizes.pair
    rows = rows.withColumn("bytes_direct", direct.cast("double")).withColumn("bytes_maps", maps.cast("double")).withColumn("bytes_reduced", reduced)
    per_ms = F.lit(8 * 1000 / cfg.clock.bits_per_s) / F.col("m")
    slower = cfg.clock.round_trip_ms + (F.col("bytes_reduced") - F.col("bytes_direct")) * per_ms
    gain = {"bytes": F.col("bytes_direct") - F.col("bytes_reduced"), "latency": -slower}
    if cfg.goal == "mix":
        score = F.lit(cfg.mix_weight) * gain["bytes"] / F.greatest(F.lit(1.0), F.col("bytes_direct")) + F.lit(1 - cfg.mix_weight) * gain["latency"] / cfg.clock.round_trip_ms
    else:
        score = gain[cfg.goal]
    return rows.withColumn("extra_round", score > 0).drop("p", "n", "least")
