"""Codec values: which code, how many lanes, which layout."""

from __future__ import annotations

from dataclasses import dataclass

NAMES = ("plain", "fixed_bytes", "bit_pack", "byte_trim", "lane_byte_trim", "elias_gamma", "shared_gamma", "shared_gamma0")
TRANSFORMS = ("none", "plus_one", "gap", "zigzag_gap")
ACCOUNTINGS = ("separator", "bare")


@dataclass(frozen=True)
class Codec:
    """A code for sequences of non-negative integers below 2 ** 32, or for width 64 below 2 ** 63.

    k is the number of values of a block; mask_batch the number of block masks stored ahead of their payloads (0: all masks of
    a chunk); accounting "bare" leaves the prefix separator out of costs and can't be stored; transform is applied to the
    values of a chunk before coding, and a chunk whose transformed values exceed the width is stored with width 64.
    """

    name: str
    k: int = 4
    width: int = 32
    mask_batch: int = 0
    accounting: str = "separator"
    transform: str = "none"

    def __post_init__(self) -> None:
        if self.name not in NAMES:
            raise ValueError(f"unknown codec {self.name!r}; one of {', '.join(NAMES)}")
        if self.k < 1 or self.mask_batch < 0:
            raise ValueError("k must be at least 1 and mask_batch at least 0")
        if self.width not in (32, 64):
            raise ValueError("width must be 32 or 64")
        if self.name == "elias_gamma" and self.transform in ("gap", "zigzag_gap"):
            raise ValueError("gaps start with 0, for which elias_gamma has no codeword")
        if self.transform not in TRANSFORMS or self.accounting not in ACCOUNTINGS:
            raise ValueError(f"transform must be one of {TRANSFORMS} and accounting one of {ACCOUNTINGS}")

    @property
    def lanes(self) -> int:
        """Values per block as stored: one for the codes that take values one at a time."""
        return {"byte_trim": 4, "lane_byte_trim": self.k, "shared_gamma": self.k, "shared_gamma0": self.k}.get(self.name, 1)

    @property
    def limit(self) -> int:
        """Values must be below this."""
        return 2**32 if self.width == 32 else 2**63

    @classmethod
    def parse(cls, text: str) -> "Codec":
        """From "name" or "name(k=8, transform=gap)"."""
        name, _, rest = text.strip().partition("(")
        options = {}
        for part in filter(None, (p.strip() for p in rest.rstrip(") ").split(","))):
            key, _, value = (x.strip() for x in part.partition("="))
            options[key] = int(value) if key in ("k", "width", "mask_batch") else value
        return cls(name.strip(), **options)

    def __str__(self) -> str:
        return f"{self.name}(k={self.k}, width={self.width}, mask_batch={self.mask_batch}, transform={self.transform})"
