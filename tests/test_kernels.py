"""Codecs, conversions and operations against plain bit arrays."""

import itertools

import numpy as np
import pytest

from flexseg.functions import codecs, runs
from flexseg.functions.params import (
    BASELINES, CodecParams, Scheme, blocks_per_word, fill_capacity, flexible, legal_lengths, pack_header, pad_bits, unpack_header,
)

SCHEMES = [*BASELINES.values(), *(flexible(c, s) for c in ("wah", "plwah", "ewah", "concise") for s in (15, 30, 60)), Scheme("verbatim", "verbatim", 64, 64, 64)]


def example() -> np.ndarray:
    """The 2,445-bit example: two long zero runs around one bit, mixed bits, zeros."""
    bits = np.zeros(2445, np.uint8)
    bits[61 * 15 + 6] = 1
    mixed = (61 + 1 + 95) * 15
    bits[mixed : mixed + 60 : 2] = 1
    return bits


def vectors():
    rng = np.random.default_rng(3)
    yield example()
    for n in (1, 14, 15, 16, 59, 60, 61, 1259, 1260, 1261):
        for density in (0.0, 0.01, 0.5, 0.99, 1.0):
            yield (rng.random(n) < density).astype(np.uint8)
    yield np.repeat(rng.random(40) < 0.5, 97).astype(np.uint8)
    yield np.concatenate([np.zeros(16_384 * 15 + 3, np.uint8), [1], np.ones(16_400 * 15, np.uint8)])


def stream(bits, s):
    return runs.from_positions(np.flatnonzero(bits), len(bits), s)


def bits_of(r, n):
    out = np.zeros(r.n_segs * r.s, np.uint8)
    out[runs.positions(r)] = 1
    assert not out[n:].any()
    return out[:n]


def test_layout_tables():
    assert legal_lengths(64, 16) == [15, 30, 60] and legal_lengths(64, 8) == [7, 14, 28, 56]
    assert legal_lengths(64, 32) == [31, 62] and legal_lengths(64, 64) == [63] and legal_lengths(32, 32) == [31] and legal_lengths(32, 8) == [7, 14, 28]
    assert [blocks_per_word(64, 16, s) for s in (15, 30, 60)] == [4, 2, 1]
    assert [blocks_per_word(64, 8, s) for s in (7, 14, 28, 56)] == [8, 4, 2, 1]
    assert pad_bits(64, 8, 56) == 7 and pad_bits(64, 16, 60) == 3
    assert fill_capacity("wah", 15) == 16_383
    assert unpack_header(pack_header(4, "plwah")) == (4, "plwah")
    with pytest.raises(ValueError):
        CodecParams(w=64, b=24)
    with pytest.raises(ValueError):
        CodecParams(lam=1.5)


def test_worked_example():
    bits = example()
    blocks = {s: codecs.encode(stream(bits, s), Scheme("x", "wah", s, 64, 64), len(bits))[1] for s in (7, 14, 15, 21, 28, 30, 31, 60, 62, 63)}
    # At s=7 a fill counts at most 63 segments, so the two long runs take 3 and 4 blocks.
    assert blocks == {7: 18, 14: 9, 15: 8, 21: 7, 28: 7, 30: 7, 31: 7, 60: 5, 62: 6, 63: 5}
    words, n = codecs.encode(stream(bits, 15), flexible("wah", 15), len(bits))
    assert (n, len(words) * 64) == (8, 128)
    assert len(codecs.encode(stream(bits, 63), BASELINES["wah64"], len(bits))[0]) * 64 == 320
    assert codecs.encode(stream(bits, 15), flexible("plwah", 15), len(bits))[1] == 7
    assert codecs.encode(stream(bits, 15), flexible("ewah", 15), len(bits))[1] == 8


@pytest.mark.parametrize("scheme", SCHEMES, ids=lambda x: x.name)
def test_round_trip(scheme):
    for bits in vectors():
        if scheme.codec == "compax" and len(bits) > 100_000:
            continue
        words, _ = codecs.encode(stream(bits, scheme.s), scheme, len(bits))
        raw = codecs.to_bytes(words, scheme.w)
        back = codecs.decode(codecs.from_bytes(raw, scheme.w), scheme, len(bits))
        assert np.array_equal(bits_of(back, len(bits)), bits)
        assert runs.cardinality(back) == bits.sum()


def test_conversions():
    for bits in vectors():
        for low, high in ((15, 30), (30, 60), (15, 60), (7, 56), (31, 62)):
            up, down = runs.convert_up(stream(bits, low), high), runs.convert_down(stream(bits, high), low)
            assert up.items() == stream(bits, high).items()
            assert np.array_equal(bits_of(down, len(bits)), bits)
            again = runs.convert_up(runs.convert_down(stream(bits, high), low), high)
            assert again.items() == stream(bits, high).items()


def test_down_conversion_of_fill_and_literal():
    x = runs.make([0, 2], [0, 0b000000000000001_100000000000000], [3, 1], 30)
    assert runs.convert_down(x, 15).items() == [(0, 0, 6), (2, 1, 1), (2, 1 << 14, 1)]


def stepwise(x, y, op):
    """The merge, one step at a time."""
    x, y = [list(i) for i in x.items()], [list(i) for i in y.items()]
    steps, out = 0, []
    while x and y:
        steps += 1
        if x[0][0] != 2 and y[0][0] != 2:
            n = min(x[0][2], y[0][2])
        else:
            n = 1
        out += [op(x[0][1], y[0][1])] * n
        for side in (x, y):
            side[0][2] -= n
            if not side[0][2]:
                side.pop(0)
    return steps, out


def test_operations():
    rng = np.random.default_rng(5)
    for n in (60, 61, 1259, 1260):
        a, b = ((rng.random(n) < d).astype(np.uint8) for d in (0.05, 0.6))
        a[200:900], b[500:1100] = 0, 1
        for s1, s2, align in itertools.product((15, 30, 60, 31, 7), (15, 30, 60, 28), ("down", "up", "auto")):
            for op in runs.OPERATIONS:
                want = {"and": a & b, "or": a | b, "xor": a ^ b, "andnot": a & (1 - b), "nand": 1 - (a & b), "nor": 1 - (a | b), "xnor": 1 - (a ^ b)}[op]
                got, _ = runs.combine(stream(a, s1), stream(b, s2), op, n, align)
                assert np.array_equal(bits_of(got, n), want), (op, s1, s2, align)
        assert np.array_equal(bits_of(runs.negate(stream(a, 15), n), n), 1 - a)
        steps, values = stepwise(stream(a, 15), stream(b, 15), lambda p, q: p & q)
        got, cost = runs.combine(stream(a, 15), stream(b, 15), "and", n)
        assert cost.iterations == steps and cost.literal_steps + cost.fill_steps == steps
        assert [v for k, v, c in got.items() for _ in range(c)] == values


def test_worked_merge():
    x = runs.make([0, 2], [0, 1 << 20 | 5], [6, 1], 30)
    y = runs.make([0, 2, 0], [0, 9, 0], [3, 1, 10], 15)
    got, cost = runs.combine(x, y, "and")
    assert cost.iterations == 5 and got.items() == [(0, 0, 14)]


def test_mixed_codecs():
    bits = list(vectors())[0]
    other = np.roll(bits, 4)
    for p, q in itertools.product(SCHEMES, SCHEMES):
        if np.gcd(p.s, q.s) < 7:
            continue
        x, y = (codecs.decode(codecs.encode(stream(v, c.s), c, len(v))[0], c, len(v)) for v, c in ((bits, p), (other, q)))
        assert np.array_equal(bits_of(runs.combine(x, y, "and")[0], len(bits)), bits & other)


def test_groups_skip_literals():
    """AND by stretches equals AND by run streams, costs and all; EWAH literals under zeros are not read."""
    rng = np.random.default_rng(8)
    for w in (32, 64):
        scheme = BASELINES[f"ewah{w}"]
        for n in (1, 63, 640, 6_000, 40_000):
            cells, streams = [], []
            for _ in range(4):
                bits = (rng.random(n) < rng.choice([0.0, 0.001, 0.3, 0.999, 1.0])) & np.repeat(rng.random(n // 500 + 1) < 0.6, 500)[:n]
                cells.append(codecs.encode(stream(bits, w), scheme, n)[0])
                streams.append(stream(bits, w))
            for i, j in itertools.product(range(4), repeat=2):
                hits, cost, z = runs.intersect_groups(codecs.ewah_groups(cells[i], w), codecs.ewah_groups(cells[j], w))
                want, by_runs = runs.combine(streams[i], streams[j], "and", n)
                assert hits == runs.cardinality(want) and cost.skipped_literals == by_runs.skipped_literals and cost.iterations == by_runs.iterations
                assert runs.positions(runs.ungrouped(z)).tolist() == runs.positions(want).tolist()
    words = codecs.encode(stream(np.arange(6400) % 2 == 0, 64), BASELINES["ewah64"], 6400)[0]
    blank = codecs.encode(stream(np.zeros(6400, bool), 64), BASELINES["ewah64"], 6400)[0]
    x = codecs.ewah_groups(words, 64)
    y = codecs.ewah_groups(blank, 64)
    x.words = np.empty(0, np.uint64)  # reading a literal would fail
    assert runs.intersect_groups(x, y)[0] == 0 and runs.intersect_groups(x, y)[1].skipped_literals == 100
