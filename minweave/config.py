"""What a sketch is made of: features, hash family, number of experiments."""

from __future__ import annotations

import hashlib
import json
from dataclasses import dataclass, field, replace

HASHES = ("xx64", "murmur32", "murmur64", "md5", "sha256")
CONFLICTS = ("max", "error", "first", "salt")


@dataclass(frozen=True)
class SketchSpec:
    """Parameters of a sketch.  Sketches can be combined only when their ``spec_id`` agrees.

    m: experiments (registers of each row).  rows: number of features.  coupled: all rows hash alike, so that an element
    draws one variate for each experiment and divides it by its weights.  salt_weight: the weight enters the hash, so that
    (id, weight) is the identity.  conflict: what to do with an id of several weights; ``max`` costs nothing, since minima keep
    the largest.  nonpositive: drop elements without a positive weight, or fail on them.
    """

    m: int = 200
    rows: int = 1
    hash: str = "xx64"
    seed: int = 0
    bits: int = 52
    coupled: bool = True
    salt_weight: bool = False
    conflict: str = field(default="max", compare=True)
    nonpositive: str = "drop"

    def __post_init__(self) -> None:
        if self.m < 1 or self.rows < 1:
            raise ValueError("a sketch needs at least one row and one register")
        if self.hash not in HASHES:
            raise ValueError(f"hash must be one of {HASHES}")
        if self.conflict not in CONFLICTS:
            raise ValueError(f"conflict must be one of {CONFLICTS}")
        if self.nonpositive not in ("drop", "error"):
            raise ValueError("nonpositive must be drop or error")
        if not 1 <= self.bits <= 52:
            raise ValueError("between 1 and 52 bits fit a double's uniform")

    @property
    def salted(self) -> bool:
        return self.salt_weight or self.conflict == "salt"

    @property
    def spec_id(self) -> str:
        """Digest of all that decides which registers two elements share; the prefix length m is not part of it."""
        told = {"hash": self.hash, "seed": self.seed, "bits": self.bits, "coupled": self.coupled, "salted": self.salted, "rows": self.rows}
        return hashlib.sha256(json.dumps(told, sort_keys=True).encode()).hexdigest()[:16]

    def with_(self, **changes: object) -> SketchSpec:
        return replace(self, **changes)


PORTABLE = SketchSpec(m=64, hash="md5")
