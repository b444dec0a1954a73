"""Parameters of the codecs."""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class CodecConfig:
    """Sizes and limits shared by all codecs; the defaults are the published ones.

    vector: values in a vector. rg_vectors: vectors in a row-group. l1_*: vectors and values of each
    that level-1 sampling looks at. k: pairs it keeps. l2_values: values of a vector that level 2 looks at.
    max_e: largest exponent. factors: whether factors beside 0 are tried. exc_pos_bits: bits of an exception's position. frb_threshold_bits: estimated
    bits a value from which a row-group leaves the decimal codec. dict_*: limits of the front-bits dictionary.
    rounding: by the constant, or the library's. arith32: doubles or floats, for the decimals of 32-bit values.
    """

    vector: int = 1024
    rg_vectors: int = 100
    l1_vectors: int = 8
    l1_values: int = 32
    k: int = 5
    l2_values: int = 32
    max_e: int = 21
    factors: bool = True
    exc_pos_bits: int = 16
    frb_threshold_bits: int = 48
    dict_bits_max: int = 3
    dict_exc_percent: int = 10
    frb_rule: str = "cost"
    rounding: str = "magic"
    arith32: str = "double"
    header_bits: int = 104

    @property
    def rg_values(self) -> int:
        return self.vector * self.rg_vectors

    @property
    def pairs(self) -> list[tuple[int, int]]:
        """All (e, f) with f <= e, larger e and then larger f first: the order that ties are broken in."""
        return [(e, f) for e in range(self.max_e, -1, -1) for f in range(e if self.factors else 0, -1, -1)]


#: Small row-groups, so that small tables have several.
TEST_CONFIG = CodecConfig(rg_vectors=10)
