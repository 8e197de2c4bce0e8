"""Options of the grid."""

from __future__ import annotations

from dataclasses import dataclass

#: Bandwidths in MB/s of sequential write, sequential read, random write, random read.
DEVICES = {
    "hdd": (104.0, 163.0, 1.6, 2.5),
    "flash": (1405.0, 2463.0, 1042.0, 577.0),
    "xpoint": (2182.0, 2528.0, 1457.0, 2210.0),
    "pfs": (119.0, 7278.0, 117.0, 6867.0),
}

#: Multipliers and offsets of the reproducible hash family; bits is prime.
BLOOM_A = (1103515245, 1566083941, 2024237689)
BLOOM_B = (12345, 7919, 104729)
BLOOM_BITS = 4099

BLOCK_BYTES = 4096
DESER_NS = 2000  # of one row; dominates on solid-state devices
DEDUP_NS = 1000  # of one duplicate row


@dataclass(frozen=True)
class GridConfig:
    """How a grid is built.

    r_bp: the threshold of both ratio gates in basis points; a pair passes if its ratio is greater.
    stages: any of range, bloom, exact, in that order of cost. ratio_base: keys of the new chunk, or
    of the target. bloom_hashes: functions of a filter, at most as many as BLOOM_A. bundle: whether
    the chunks that an extraction makes for a row share a file. dim: floats of a vector. shards: parts
    of a table that decide for themselves. lineage_every: waves between two cuts of the lineage.
    """

    r_bp: int = 200
    r_bloom_bp: int | None = None
    r_exact_bp: int | None = None
    ratio_base: str = "new"
    stages: tuple[str, ...] = ("range", "bloom", "exact")
    bloom_bits: int = BLOOM_BITS
    bloom_hashes: int = len(BLOOM_A)
    bundle: bool = True
    reset: str = "none"  # none, fixed, cost, history
    reset_every: int = 20
    device: str = "hdd"
    dim: int = 64
    shards: int = 1
    lineage_every: int = 2
    extract_mode: str = "rewrite"  # or tombstone: vectors stay where they are, deaths are written beside them
    blocking: str = "g2c"  # or g2c+c2s: what of a construction holds up training

    @property
    def bloom_bp(self) -> int:
        return self.r_bp if self.r_bloom_bp is None else self.r_bloom_bp

    @property
    def exact_bp(self) -> int:
        return self.r_bp if self.r_exact_bp is None else self.r_exact_bp

    @property
    def row_bytes(self) -> int:
        return 8 + 4 * self.dim
