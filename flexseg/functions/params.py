"""Word layout: legal segment lengths, blocks of a word, fill capacities, header byte."""

from __future__ import annotations

from dataclasses import dataclass

#: Method ids of the header byte.
METHODS = ("verbatim", "wah", "plwah", "ewah", "concise", "compax", "vlc")


def _power_of_two(x: int) -> bool:
    return x > 0 and x & (x - 1) == 0


def legal_lengths(w: int, b: int) -> list[int]:
    """Segment lengths that stay aligned: b - 1 times every power of two up to w / b."""
    if not (_power_of_two(w) and _power_of_two(b) and b <= w):
        raise ValueError(f"b must divide w and both be powers of two: w={w}, b={b}")
    return [(b - 1) << i for i in range((w // b).bit_length())]


def blocks_per_word(w: int, b: int, s: int) -> int:
    """Blocks of s bits behind the header of w / b flag bits."""
    return (b - 1) * w // (b * s)


def pad_bits(w: int, b: int, s: int) -> int:
    """Header bits that no block uses."""
    return w // b - blocks_per_word(w, b, s)


def position_bits(s: int) -> int:
    """Bits that name one of s positions, or none."""
    return s.bit_length()


def fill_capacity(codec: str, s: int) -> int:
    """Most segments that one fill block counts."""
    bits = {"plwah": s - 1 - position_bits(s), "concise": s - 1 - position_bits(s), "ewah": s - 1 - s // 2}.get(codec, s - 1)
    return (1 << bits) - 1


def pack_header(multiplier: int, method: str) -> int:
    """High nibble: the segment length as a multiple of b - 1; low nibble: the method."""
    return multiplier << 4 | METHODS.index(method)


def unpack_header(byte: int) -> tuple[int, str]:
    return byte >> 4 & 15, METHODS[byte & 15]


@dataclass(frozen=True)
class CodecParams:
    """Parameters of an index: word size, alignment factor, trade-off, rows of a chunk."""

    w: int = 64
    b: int = 16
    lam: float = 0.2
    #: A multiple of every segment length in use: 7, 14, 21, 28, 56, 15, 30, 60, 31, 62, 63, 32, 64.
    chunk_rows: int = 624_960

    def __post_init__(self):
        legal_lengths(self.w, self.b)
        if not 0 <= self.lam <= 1:
            raise ValueError(f"lam must lie in [0, 1]: {self.lam}")

    @property
    def lengths(self) -> list[int]:
        return legal_lengths(self.w, self.b)


@dataclass(frozen=True)
class Scheme:
    """A codec at one segment length and word layout, such as the classical baselines."""

    name: str
    codec: str
    s: int
    w: int
    b: int


def flexible(codec: str, s: int, params: CodecParams | None = None) -> Scheme:
    """A codec inside the framework at a legal length."""
    params = params or CodecParams()
    if s not in params.lengths:
        raise ValueError(f"{s} is not among the legal lengths {params.lengths}")
    return Scheme(f"flex_{codec}_{s}", codec, s, params.w, params.b)


#: The fixed-length baselines. A word of theirs holds one block; EWAH has full-word literals.
BASELINES = {
    x.name: x
    for x in (
        Scheme("wah32", "wah", 31, 32, 32),
        Scheme("wah64", "wah", 63, 64, 64),
        Scheme("plwah32", "plwah", 31, 32, 32),
        Scheme("concise32", "concise", 31, 32, 32),
        Scheme("compax32", "compax", 31, 32, 32),
        Scheme("ewah32", "ewah_full", 32, 32, 32),
        Scheme("ewah64", "ewah_full", 64, 64, 64),
        *(Scheme(f"vlc{s}", "vlc", s, 64, 64) for s in (7, 14, 21, 28)),
    )
}
