"""Every knob of the methods, with the defaults that the experiments use."""

from __future__ import annotations

from dataclasses import dataclass, replace

from ..functions.bloom import best_hashes, load_factor

UNITS = 1_000_000  # score units: a score of 1 is so many


@dataclass(frozen=True)
class Sizes:
    """Bytes of what travels between a site and the coordinator."""

    pair: int = 16
    number: int = 8
    column: int = 4
    term: int = 16


@dataclass(frozen=True)
class Clock:
    """Disk, network and processor model; times in milliseconds. The processor's share is a constant for each entry, so that it repeats."""

    seek_ms: float = 9.0
    disk_bytes_per_s: float = 8_000_000
    packet: int = 1024
    round_trip_ms: float = 150.0
    bits_per_s: float = 800_000
    random_to_sorted: float = 20.0
    cpu_ms_per_entry: float = 0.001


@dataclass(frozen=True)
class Config:
    k: int = 20
    agg: str = "sum"  # sum, wsum, max, min
    n_buckets: int = 100
    hist_form: str = "equiwidth"  # equiwidth, equidepth, log
    high_policy: str = "mass"  # mass, docs, error
    high_share: float = 0.10
    fpp_round1: float = 0.004
    hashes: int | None = None
    impute_hit: str = "avg"  # avg, ub, lb
    impute_low: str = "weighted_avg"  # weighted_avg, zero, ub, lb
    cap_imputed: bool = False
    fpp_round2: float = 0.06
    map_kind: str = "bucket"  # bit, bucket
    column_rule: str = "ub"  # ub, avg, lb, count, majority, weighted
    count: int = 2
    weight_of_mark: str = "avg"  # avg, max, sd
    mark_z: float = 1.0
    candidate_scope: str = "unsent"  # unsent, all
    credit_known: bool = False
    empty_bound: str = "zero"  # zero, cut
    final_fill: str = "received"  # received, sketch
    refine_estimate: bool = False
    resend: bool = True  # the two-round form sends again what its first round has sent
    goal: str = "bytes"  # bytes, latency, mix
    mix_weight: float = 0.5
    linear_hash: bool = False
    sizes: Sizes = Sizes()
    clock: Clock = Clock()
    seed: int = 42

    @property
    def h(self) -> int:
        return self.hashes or best_hashes(self.fpp_round1)

    @property
    def lf(self) -> float:
        return load_factor(self.fpp_round2)

    def but(self, **changes) -> "Config":
        return replace(self, **changes)
