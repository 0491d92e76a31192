"""Defaults in one place."""

from __future__ import annotations

from dataclasses import dataclass, replace


@dataclass(frozen=True)
class ChunkSpec:
    """How objects are cut: kind 'fixed' or 'variable'; avg is the size or target size in bytes."""

    kind: str = "variable"
    avg: int = 8192
    least: int | None = None
    most: int | None = None

    @property
    def low(self) -> int:
        return self.avg // 4 if self.least is None else self.least

    @property
    def high(self) -> int:
        return self.avg * 4 if self.most is None else self.most

    def scaled(self, factor: float) -> ChunkSpec:
        return replace(self, avg=max(64, int(self.avg * factor)))


#: The size ladder, and the same ladder for corpora of short texts.
SMALL, DEFAULT, LARGE = ChunkSpec(avg=2048), ChunkSpec(avg=8192), ChunkSpec(avg=32768)
SMALL_SCALED, DEFAULT_SCALED, LARGE_SCALED = (ChunkSpec(avg=x.avg // 4) for x in (SMALL, DEFAULT, LARGE))


@dataclass(frozen=True)
class Config:
    """One run of the regroup codec."""

    chunks: ChunkSpec = DEFAULT
    codec: str = "gzip"
    level: int | None = None
    n_features: int = 16
    n_slots: int = 4
    matching: str = "greedy"  # greedy, sorted, best, components, features
    mover: str = "shuffle"  # shuffle, memory, per_chunk, multipass, auto
    band_bytes: int | None = None
    frame_bytes: int = 64 << 20
    sample_bits: int = 0
    seed: int = 17
    seam: str = "cut"  # cut: a stripe is read on its own; halo: with the bytes before it that its first windows reach into

    def but(self, **changes) -> Config:
        return replace(self, **changes)


#: The archive's setting: 12 features in 3 slots, grouped by sorting.
ARCHIVE = Config(n_features=12, n_slots=3, matching="sorted")
STRIPE_BYTES = 4 << 20
REGION_BYTES = 128 << 10
OPEN_REGIONS = 48 << 10
BAND_SHARE = 0.6
REPEATS = 3
