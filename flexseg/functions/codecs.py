"""Codecs: run streams to packed words and back.

Inside the framework a word begins with one flag bit per block (1: fill), followed by the blocks'
payloads, first block highest; a block never crosses a word. The last word is padded with fills
of count 0, which decode to nothing. The codecs differ in the payload of a fill:

* wah: fill bit, count
* plwah: fill bit, position of the one differing bit in the literal that follows (0: none), count
* concise: the same for the literal that precedes
* ewah: fill bit, count, number of literal blocks that follow
* compax: four kinds of 32-bit words; fill-literal-fill and literal-fill-literal condensed when the
  literals have one dirty byte and the counts fit a byte; ones are literals
* vlc: wah blocks of s + 1 bits without any alignment
* ewah_full: markers and literals of whole words, without flags
* verbatim: the bits themselves
"""

from __future__ import annotations

import struct
import zlib

import numpy as np

from flexseg.functions.params import Scheme, blocks_per_word, fill_capacity, position_bits
from flexseg.functions.runs import LITERAL, ONE, ZERO, Groups, Runs, canonical, from_positions, make, mask, positions, ungrouped

U = np.uint64


# -- words and blocks ----------------------------------------------------------------------------


def pack(flag: np.ndarray, payload: np.ndarray, w: int, b: int, s: int) -> np.ndarray:
    """Blocks to words (uint64 values, the low w bits in use)."""
    each = blocks_per_word(w, b, s)
    words = -(-len(flag) // each)
    flags, payloads = np.ones(words * each, U), np.zeros(words * each, U)
    flags[: len(flag)], payloads[: len(payload)] = flag, payload
    out = np.zeros(words, U)
    for i in range(each):
        out |= flags[i::each] << U(w - 1 - i)
        out |= payloads[i::each] << U(w - w // b - (i + 1) * s)
    return out


def unpack(words: np.ndarray, w: int, b: int, s: int) -> tuple[np.ndarray, np.ndarray]:
    each = blocks_per_word(w, b, s)
    flag, payload = np.empty(len(words) * each, bool), np.empty(len(words) * each, U)
    for i in range(each):
        flag[i::each] = (words >> U(w - 1 - i)) & U(1) > 0
        payload[i::each] = (words >> U(w - w // b - (i + 1) * s)) & mask(s)
    return flag, payload


def to_bytes(words: np.ndarray, w: int) -> bytes:
    return words.astype("<u4" if w == 32 else "<u8").tobytes()


def from_bytes(raw: bytes, w: int) -> np.ndarray:
    return np.frombuffer(raw, "<u4" if w == 32 else "<u8").astype(U)


def _split(kind, value, n, capacity: int):
    """Fills in pieces of at most `capacity`: full ones first; also which piece is first or last."""
    pieces = np.where(kind == LITERAL, 1, -(-n // capacity))
    at = np.repeat(np.arange(len(pieces)), pieces)
    index = np.arange(len(at)) - np.repeat(np.cumsum(pieces) - pieces, pieces)
    last = index == pieces[at] - 1
    count = np.where(kind[at] == LITERAL, 1, np.where(last, n[at] - (pieces[at] - 1) * capacity, capacity))
    return at, count, index == 0, last


def pack_positions(at: np.ndarray) -> bytes:
    """Rising positions below 2^32, as the gaps between them in the shortest integers that hold them, deflated."""
    gaps = np.diff(at) - 1
    width = next(k for k in (1, 2, 4) if not len(gaps) or gaps.max() < 1 << 8 * k)
    return struct.pack("<BI", width, int(at[0])) + zlib.compress(gaps.astype(f"<u{width}").tobytes(), 1)


def unpack_positions(parts: list[bytes]) -> np.ndarray:
    """The positions in all parts, rising."""
    out = []
    for raw in parts:
        width, first = struct.unpack_from("<BI", raw)
        gaps = np.frombuffer(zlib.decompress(raw[5:]), f"<u{width}").astype(np.int64)
        out.append(np.concatenate(([first], first + np.cumsum(gaps + 1))))
    out.sort(key=lambda x: x[0])
    at = np.concatenate(out)
    return at if len(out) < 2 or (at[1:] > at[:-1]).all() else np.unique(at)


# -- codecs with one word header -----------------------------------------------------------------


def _wah_blocks(runs: Runs, s: int):
    at, count, _, _ = _split(runs.kind, runs.value, runs.n, fill_capacity("wah", s))
    literal = runs.kind[at] == LITERAL
    fill = (runs.kind[at] == ONE).astype(U) << U(s - 1) | count.astype(U)
    return ~literal, np.where(literal, runs.value[at], fill)


def _wah_runs(flag, payload, s: int) -> Runs:
    kind = np.where(flag, payload >> U(s - 1), LITERAL)
    return canonical(kind, np.where(flag, U(0), payload), np.where(flag, payload & mask(s - 1), 1), s)


def _odd_bit(fill: np.ndarray, value: np.ndarray, s: int) -> np.ndarray:
    """Position, from 1, of the one bit in which a literal differs from a fill; else 0."""
    differ = np.where(fill == ONE, ~value & mask(s), value)
    single = np.bitwise_count(differ) == 1
    return np.where(single, s - np.log2(np.maximum(differ, 1).astype(np.float64)).astype(np.int64), 0)


def _absorbing_blocks(runs: Runs, s: int, after: bool):
    """PLWAH (after) and Concise (before): at most one literal joins a fill, left to right."""
    p, capacity = position_bits(s), fill_capacity("plwah", s)
    at, count, first, last = _split(runs.kind, runs.value, runs.n, capacity)
    kind, value = runs.kind[at], runs.value[at]
    literal = kind == LITERAL
    odd, gone = np.zeros(len(at), np.int64), np.zeros(len(at), bool)
    if len(at) > 1:
        # A literal has one neighbour on the side in question, so no literal is taken twice.
        fill, lit = (slice(None, -1), slice(1, None)) if after else (slice(1, None), slice(None, -1))
        fits = ~literal[fill] & literal[lit] & (last[fill] if after else first[fill])
        place = np.where(fits, _odd_bit(kind[fill], value[lit], s), 0)
        odd[fill] = place
        gone[lit] = place > 0
    body = (kind == ONE).astype(U) << U(s - 1) | odd.astype(U) << U(s - 1 - p) | count.astype(U)
    keep = ~gone
    return ~literal[keep], np.where(literal, value, body)[keep]


def _absorbing_runs(flag, payload, s: int, after: bool) -> Runs:
    p = position_bits(s)
    bit = payload >> U(s - 1)
    odd = ((payload >> U(s - 1 - p)) & mask(p)).astype(np.int64)
    count = (payload & mask(s - 1 - p)).astype(np.int64)
    taken = flag & (odd > 0)
    single = np.where(taken, U(1) << np.where(taken, s - odd, 0).astype(U), U(0))
    extra = np.where(bit == 1, ~single & mask(s), single)
    own, other = (0, 1) if after else (1, 0)
    kind, value, n = np.zeros(2 * len(flag), np.uint8), np.zeros(2 * len(flag), U), np.zeros(2 * len(flag), np.int64)
    kind[own::2], value[own::2], n[own::2] = np.where(flag, bit, LITERAL), np.where(flag, U(0), payload), np.where(flag, count, 1)
    kind[other::2], value[other::2], n[other::2] = LITERAL, extra, taken
    return canonical(kind, value, n, s)


def _ewah_groups(runs: Runs, run_most: int, literals_most: int):
    """Markers in order: bit, count, literals that follow; and the literals."""
    literal = runs.kind == LITERAL
    markers: list[tuple[int, int, int]] = []
    edges = np.flatnonzero(np.concatenate(([True], ~literal[1:] | (literal[1:] != literal[:-1])))) if len(literal) else []
    ends = [*edges[1:], len(literal)] if len(edges) else []
    for start, end in zip(edges, ends):
        if literal[start]:
            left = int(end - start)
            if markers and markers[-1][2] == 0:
                bit, n, _ = markers[-1]
                markers[-1] = (bit, n, min(left, literals_most))
                left -= markers[-1][2]
            while left > 0:
                markers.append((0, 0, min(left, literals_most)))
                left -= markers[-1][2]
        else:
            left, bit = int(runs.n[start]), int(runs.kind[start])
            while left > 0:
                markers.append((bit, min(left, run_most), 0))
                left -= markers[-1][1]
    return markers or [(0, 0, 0)], runs.value[literal]


def _interleaved(markers, bodies, literals):
    """Markers' bodies with the literals behind each, and which of them is a marker."""
    counts = np.array([m[2] for m in markers], np.int64)
    place = np.arange(len(markers)) + np.cumsum(counts) - counts
    is_marker = np.zeros(len(markers) + len(literals), bool)
    is_marker[place] = True
    out = np.empty(len(is_marker), U)
    out[place], out[~is_marker] = bodies, literals
    return is_marker, out


def _marker_bodies(markers, s: int) -> np.ndarray:
    p = s // 2
    return np.array([bit << (s - 1) | n << p | m for bit, n, m in markers], U)


def _read_marker(body: np.ndarray, s: int):
    p = s // 2
    return body >> U(s - 1), ((body >> U(p)) & mask(s - 1 - p)).astype(np.int64), (body & mask(p)).astype(np.int64)


def _ewah_blocks(runs: Runs, s: int):
    markers, literals = _ewah_groups(runs, fill_capacity("ewah", s), (1 << s // 2) - 1)
    return _interleaved(markers, _marker_bodies(markers, s), literals)


def _ewah_runs(flag, payload, s: int) -> Runs:
    bit, count, _ = _read_marker(payload, s)
    return canonical(np.where(flag, bit, LITERAL), np.where(flag, U(0), payload), np.where(flag, count, 1), s)


# -- codecs of their own layout ------------------------------------------------------------------


def _ewah_full_words(runs: Runs, w: int) -> np.ndarray:
    markers, literals = _ewah_groups(runs, fill_capacity("ewah", w), (1 << w // 2) - 1)
    return _interleaved(markers, _marker_bodies(markers, w), literals)[1]


def ewah_groups(words: np.ndarray, w: int) -> Groups:
    """The groups of a vector of markers and whole-word literals, its literals left where they are.

    Markers tell where the next one is, so they must be followed one by one; what they say is read
    for all at once, and no literal is looked at.
    """
    skip = ((words & mask(w // 2)) + U(1)).astype(np.int64).tolist()
    at, places = 0, []
    while at < len(skip):
        places.append(at)
        at += skip[at]
    place = np.array(places, np.int64)
    bit, count, literals = _read_marker(words[place], w)
    kind, n, offset = (np.empty(2 * len(place), t) for t in (np.uint8, np.int64, np.int64))
    kind[::2], kind[1::2] = bit, LITERAL
    n[::2], n[1::2] = count, literals
    offset[::2], offset[1::2] = 0, place + 1
    some = n > 0
    return Groups(kind[some], n[some], offset[some], words, w)


def _ewah_full_runs(words: np.ndarray, w: int) -> Runs:
    return ungrouped(ewah_groups(words, w))


def _vlc_words(runs: Runs, s: int, w: int) -> np.ndarray:
    flag, payload = _wah_blocks(runs, s)
    block, out = flag.astype(U) << U(s) | payload, []
    # Steps of a multiple of 64 blocks end where a word does.
    for at in range(0, max(1, len(block)), 1 << 16):
        bits = ((block[at : at + (1 << 16), None] >> np.arange(s, -1, -1, dtype=U)) & U(1)).astype(np.uint8).ravel()
        bits = np.pad(bits, (0, -len(bits) % w))
        out.append(np.packbits(bits).view(">u8").astype(U))
    return np.concatenate(out)


def _vlc_runs(words: np.ndarray, s: int, n_segs: int) -> Runs:
    bits = np.unpackbits(words.astype(">u8").view(np.uint8))
    blocks = len(bits) // (s + 1)
    rows = bits[: blocks * (s + 1)].reshape(blocks, s + 1).astype(U)
    payload = (rows[:, 1:] << np.arange(s - 1, -1, -1, dtype=U)).sum(1, dtype=U)
    flag = rows[:, 0] > 0
    count = np.where(flag, payload & mask(s - 1), 1).astype(np.int64)
    # What is behind the last segment is padding.
    inside = np.cumsum(count) - count < n_segs
    return _wah_runs(flag[inside], payload[inside], s)


#: Kinds of a Compax word by its two bits below the flag.
_FILL, _FLF, _LFL = 0, 1, 2


def _dirty_byte(value: int) -> tuple[int, int] | None:
    """Place and value of a literal's only non-zero byte."""
    dirty = [(i, value >> 8 * i & 255) for i in range(4) if value >> 8 * i & 255]
    return dirty[0] if len(dirty) == 1 else None


def _compax_words(runs: Runs) -> np.ndarray:
    items: list[tuple[bool, int]] = []  # (is a zero fill, count or bits)
    for kind, value, n in runs.items():
        if kind == ZERO:
            most = (1 << 29) - 1
            items += [(True, most)] * ((n - 1) // most) + [(True, (n - 1) % most + 1)]
        else:
            items += [(False, value)] * n
    out, at = [], 0
    while at < len(items):
        three = items[at : at + 3]
        if len(three) == 3:
            shape = tuple(x[0] for x in three)
            if shape == (True, False, True) and three[0][1] < 256 and three[2][1] < 256 and (d := _dirty_byte(three[1][1])):
                out.append(1 << 31 | _FLF << 29 | d[0] << 24 | three[0][1] << 16 | d[1] << 8 | three[2][1])
                at += 3
                continue
            if shape == (False, True, False) and three[1][1] < 256 and (d := _dirty_byte(three[0][1])) and (e := _dirty_byte(three[2][1])):
                out.append(1 << 31 | _LFL << 29 | d[0] << 26 | d[1] << 18 | three[1][1] << 10 | e[0] << 8 | e[1])
                at += 3
                continue
        fill, x = items[at]
        out.append(1 << 31 | _FILL << 29 | x if fill else x)
        at += 1
    return np.array(out, U)


def _compax_runs(words: np.ndarray) -> Runs:
    """Every word gives up to three entries; what a word lacks has no segments."""
    flag, what = words >> U(31) > 0, (words >> U(29)) & U(3)
    fill, flf, lfl = flag & (what == _FILL), flag & (what == _FLF), flag & (what == _LFL)
    byte = lambda at, place: ((words >> U(at)) & U(255)) << (U(8) * ((words >> U(place)) & U(3)))
    number = lambda at: ((words >> U(at)) & U(255)).astype(np.int64)
    kind, value, n = np.zeros((len(words), 3), np.uint8), np.zeros((len(words), 3), U), np.zeros((len(words), 3), np.int64)
    kind[:, 0], kind[:, 1], kind[:, 2] = np.where(~flag | lfl, LITERAL, ZERO), np.where(flf, LITERAL, ZERO), np.where(lfl, LITERAL, ZERO)
    value[:, 0] = np.where(lfl, byte(18, 26), np.where(flag, U(0), words))
    value[:, 1], value[:, 2] = np.where(flf, byte(8, 24), U(0)), np.where(lfl, byte(0, 8), U(0))
    n[:, 0] = np.where(fill, (words & mask(29)).astype(np.int64), np.where(flf, number(16), 1))
    n[:, 1], n[:, 2] = np.where(flf, 1, np.where(lfl, number(10), 0)), np.where(flf, number(0), np.where(lfl, 1, 0))
    return canonical(kind.ravel(), value.ravel(), n.ravel(), 31)


def _verbatim_words(runs: Runs, n_bits: int, w: int) -> np.ndarray:
    bits = np.zeros(-(-n_bits // w) * w, np.uint8)
    bits[positions(runs)] = 1
    return np.packbits(bits).view(">u4" if w == 32 else ">u8").astype(U)


def word_positions(words: np.ndarray, w: int) -> np.ndarray:
    """Positions of the set bits of verbatim words."""
    return np.flatnonzero(np.unpackbits(words.astype(">u4" if w == 32 else ">u8").view(np.uint8)))


def _verbatim_runs(words: np.ndarray, n_bits: int, s: int, w: int) -> Runs:
    bits = np.unpackbits(words.astype(">u4" if w == 32 else ">u8").view(np.uint8))[:n_bits]
    return from_positions(np.flatnonzero(bits), n_bits, s)


_BLOCKS = {
    "wah": (_wah_blocks, _wah_runs),
    "plwah": (lambda r, s: _absorbing_blocks(r, s, True), lambda f, p, s: _absorbing_runs(f, p, s, True)),
    "concise": (lambda r, s: _absorbing_blocks(r, s, False), lambda f, p, s: _absorbing_runs(f, p, s, False)),
    "ewah": (_ewah_blocks, _ewah_runs),
}


def encode(runs: Runs, scheme: Scheme, n_bits: int) -> tuple[np.ndarray, int]:
    """Words and number of blocks of a stream at the scheme's segment length."""
    if scheme.codec == "verbatim":
        words = _verbatim_words(runs, n_bits, scheme.w)
    elif scheme.codec == "ewah_full":
        words = _ewah_full_words(runs, scheme.w)
    elif scheme.codec == "compax":
        words = _compax_words(runs)
    elif scheme.codec == "vlc":
        return _vlc_words(runs, scheme.s, scheme.w), len(_wah_blocks(runs, scheme.s)[0])
    else:
        flag, payload = _BLOCKS[scheme.codec][0](runs, scheme.s)
        return pack(flag, payload, scheme.w, scheme.b, scheme.s), len(flag)
    return words, len(words)


def decode(words: np.ndarray, scheme: Scheme, n_bits: int) -> Runs:
    """The canonical stream of an encoded vector."""
    if scheme.codec == "verbatim":
        return _verbatim_runs(words, n_bits, scheme.s, scheme.w)
    if scheme.codec == "ewah_full":
        return _ewah_full_runs(words, scheme.w)
    if scheme.codec == "compax":
        return _compax_runs(words)
    if scheme.codec == "vlc":
        return _vlc_runs(words, scheme.s, -(-n_bits // scheme.s))
    flag, payload = unpack(words, scheme.w, scheme.b, scheme.s)
    return _BLOCKS[scheme.codec][1](flag, payload, scheme.s)
