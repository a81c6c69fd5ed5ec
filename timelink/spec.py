"""Parameters that owners agree on."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame
from pyspark.sql import types as T

ATTRIBUTES = ("first_name", "last_name", "street", "city", "zipcode")
YEAR, MONTH = 365, 30


def horizon_days(n: int, unit: str = "day") -> int:
    """Days of n days, months of 30 days or years of 365 days."""
    return n * {"day": 1, "month": MONTH, "year": YEAR}[unit]


def paper_grid() -> tuple[int, ...]:
    """1 to 10 years by one and 20 to 50 years by ten."""
    return tuple(horizon_days(y, "year") for y in (*range(1, 11), 20, 30, 40, 50))


@dataclass(frozen=True)
class LinkSpec:
    attrs: tuple[str, ...] = ATTRIBUTES
    q: int = 2
    bits: int = 1000
    hashes: int = 30
    sample: int | None = 50_000  # records of an owner in the first phase; None: all
    min_entities: int = 10
    horizons: tuple[int, ...] = (91, 182, 365, 730, 1095, 1825)
    rounds: int = 20  # blocking rounds
    positions: int = 100  # sampled bits of a blocking round
    threshold: float = 0.8
    segment_threshold: float | None = None
    secret: str = "owners-only"
    seed: int = 17
    key_bits: int = 128
    owners: int = 2

    def __post_init__(self):
        checks = {
            "attrs": len(self.attrs) > 0 and len(set(self.attrs)) == len(self.attrs),
            "q": self.q >= 1,
            "bits": len(self.attrs) <= self.bits <= 1008,
            "hashes": self.hashes >= 1,
            "horizons": len(self.horizons) > 0 and all(a < b for a, b in zip(self.horizons, self.horizons[1:], strict=False)) and self.horizons[0] > 0,
            "positions": 1 <= self.positions <= self.bits,
            "rounds": self.rounds >= 1,
            "threshold": 0 <= self.threshold <= 1,
            "owners": self.owners >= 2,
        }
        if bad := [k for k, ok in checks.items() if not ok]:
            raise ValueError(f"bad parameters: {', '.join(bad)}")

    @property
    def low_segment(self) -> float:
        return self.threshold if self.segment_threshold is None else self.segment_threshold

    def but(self, **changes) -> LinkSpec:
        return replace(self, **changes)

    @staticmethod
    def paper() -> LinkSpec:
        """The values that the experiments state."""
        return LinkSpec(horizons=paper_grid())

    def validate(self, register: DataFrame) -> DataFrame:
        """The register, if it has owner, rid, entity and day as integers and all attributes as strings."""
        kinds = {f.name: f.dataType for f in register.schema.fields}
        for c in ("owner", "rid", "entity", "day"):
            if not isinstance(kinds.get(c), T.IntegralType):
                raise TypeError(f"{c} has to be an integer column")
        for c in self.attrs:
            if not isinstance(kinds.get(c), T.StringType):
                raise TypeError(f"{c} has to be a string column; cast it explicitly")
        return register
