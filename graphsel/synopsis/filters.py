"""Stratified Bloom filters in memory: which stratum of counts a word belongs to, wrong answers of the filters included."""

from __future__ import annotations

import xxhash
from pyspark.sql import DataFrame

from graphsel.synopsis.build import sbf_bitmaps, sbf_strata

_SEED = 42
_PAGE = 32768


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def fingerprint(word: str) -> str:
    """The 64-bit hash that stands for a word, as Spark writes it."""
    return format(xxhash.xxh64_intdigest(word.encode(), _SEED), "X")


class Filters:
    """The strata of one attribute, lowest first: mean count, bits, hashes, and the bits that are set."""

    def __init__(self, strata: list[tuple[int, float, int, int, bytes]]):
        self.strata = sorted(strata)
        self.seeds = [xxhash.xxh64_intdigest(h.to_bytes(4, "little"), _SEED) for h in range(max((s[3] for s in strata), default=0))]

    def mean(self, word: str) -> float | None:
        """Mean count of the lowest stratum whose filter says yes; None where none does."""
        data = word.encode()
        spots = [_signed(xxhash.xxh64_intdigest(data, seed)) for seed in self.seeds]
        for _, mean, bits, hashes, held in self.strata:
            if all(held[(at := (spot - 1) % bits) >> 3] >> (at & 7) & 1 for spot in spots[:hashes]):
                return mean
        return None

    def size_bytes(self) -> int:
        return sum(-(-bits // 8) + 24 for _, _, bits, _, _ in self.strata)


def load_filters(bag: DataFrame, k: int) -> dict[str, Filters]:
    """The filters of the ``k`` most frequent words of each attribute; their size follows from ``k`` alone."""
    means = {(r["a"], r["stratum"]): r["mean_ents"] for r in sbf_strata(bag, k).collect()}
    pages: dict[tuple, dict[int, bytes]] = {}
    for r in sbf_bitmaps(bag, k).collect():
        pages.setdefault((r["a"], r["stratum"], r["bits"], r["hashes"]), {})[r["page"]] = bytes(r["bitmap"])
    out: dict[str, list] = {}
    for (a, stratum, bits, hashes), own in pages.items():
        empty = bytes(_PAGE // 8)
        held = bytearray(b"".join(own.get(p, empty) for p in range(1, -(-bits // _PAGE) + 1)))
        if own.get(0, empty)[0] & 1:  # spot 0 has a page of its own, all others lie one further down than their number
            held[(bits - 1) >> 3] |= 1 << ((bits - 1) & 7)
        held = bytes(held[: -(-bits // 8)])
        out.setdefault(a, []).append((stratum, means[a, stratum], bits, hashes, held))
    return {a: Filters(strata) for a, strata in out.items()}
