"""What a sketch and an index page look like; frozen, and stored beside an index."""

from __future__ import annotations

import json
from dataclasses import asdict, dataclass


@dataclass(frozen=True)
class SketchSpec:
    """``m`` bitmaps of ``bits`` bits; several share a BIGINT word.

    scheme: ``xxhash64`` is the fast one, ``md5`` gives the same integers in other
    SQL engines. estimator: ``fm``, or ``corrected`` for small sets.
    """

    bits: int = 24
    m: int = 16
    scheme: str = "xxhash64"
    estimator: str = "fm"
    constant: float = 1.29
    empty_as_zero: bool = True

    def __post_init__(self) -> None:
        if not 1 <= self.bits <= 62 or self.m < 1:
            raise ValueError("bits must be 1..62 and m at least 1")
        if self.scheme not in ("md5", "xxhash64") or self.estimator not in ("fm", "corrected"):
            raise ValueError("unknown scheme or estimator")

    @property
    def per_word(self) -> int:
        return 63 // self.bits

    @property
    def words(self) -> list[str]:
        return [f"w{i}" for i in range(-(-self.m // self.per_word))]

    def to_json(self) -> str:
        return json.dumps(asdict(self), sort_keys=True)

    @classmethod
    def from_json(cls, text: str) -> SketchSpec:
        return cls(**json.loads(text))

    def require(self, other: SketchSpec) -> None:
        if (self.bits, self.m, self.scheme) != (other.bits, other.m, other.scheme):
            raise ValueError(f"sketches of {other} can't be read as {self}")

    def saturates_at(self) -> float:
        """An estimate near this is no longer one: all bits may be set."""
        return self.constant * self.m * 2.0**self.bits

    def expected_error(self) -> float:
        """Mean absolute relative error of many bitmaps with stochastic averaging."""
        return 0.62 / self.m**0.5

    def standard_error(self) -> float:
        return 0.78 / self.m**0.5


@dataclass(frozen=True)
class PageModel:
    """Entries a page: a time, a pointer and the bitmaps of an entry; a spatial entry has a rectangle and a pointer."""

    page: int = 1024
    time_bytes: int = 4
    pointer_bytes: int = 4
    coordinate_bytes: int = 4

    def entry_bytes(self, spec: SketchSpec) -> int:
        return self.time_bytes + self.pointer_bytes + -(-spec.bits * spec.m // 8)

    def fanout(self, spec: SketchSpec) -> int:
        return max(2, self.page // self.entry_bytes(spec))

    def spatial_fanout(self) -> int:
        return self.page // (4 * self.coordinate_bytes + self.pointer_bytes)

    def tuples(self, tuple_bytes: int = 16) -> int:
        return self.page // tuple_bytes

    def height(self, entries: int, fanout: int) -> int:
        h, pages = 1, -(-max(1, entries) // fanout)
        while pages > 1:
            h, pages = h + 1, -(-pages // fanout)
        return h
