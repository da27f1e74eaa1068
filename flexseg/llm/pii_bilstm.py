"""Personal data: base patterns, and a character BiLSTM with CRF transitions that adds to them.

The network is trained in numpy from labelled spans: windows around the base patterns' matches in
a bounded sample of documents, and copies of them in which matches are replaced by other written
forms (no plus sign, other separators, blanks around signs) or by numbers that are no personal
data, and in which such forms and numbers also stand between other words. Texts are decoded in
overlapping windows on a fixed grid; every character takes its scores from the window in which it
stands most inside, and one Viterbi pass over each stretch of windows reconciles them.

A span of any kind must hold a digit or an at sign. Windows without one can hold no span under
that constraint, so the network need not run there; no text is cut short by this.
"""

from __future__ import annotations

import hashlib
import re
from bisect import bisect_left
from itertools import accumulate

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flexseg.llm.common import tidy

KINDS = ("email", "ip", "card", "phone")
#: Labels: outside, then begin and inside of each kind.
LABELS = 1 + 2 * len(KINDS)

#: Window and step of the grid in code points; windows in one batch; sizes of the network.
WINDOW, STRIDE, BATCH, EMBED, HIDDEN = 96, 48, 256, 12, 16
#: Documents sampled for training in expectation, windows trained on, gradient steps and batch.
FIT_DOCS, FIT_WINDOWS, FIT_STEPS, FIT_BATCH, RATE, SEED = 20_000, 3_000, 450, 48, 0.02, 17

LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
DOMAIN = re.compile(r"[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
#: Starts at the beginning of a run of digits only, where the leftmost match always starts.
IP = re.compile(r"(?<![0-9])[0-9]++(\.[0-9]++){3}")
CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
TRIGGER = re.compile(r"[0-9@]")
#: Code points of a training snippet at most, but for the last 16.
LONGEST = 1_000


def luhn(digits: str) -> bool:
    total = 0
    for at, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        total += d if at % 2 == 0 else (2 * d - 9 if d > 4 else 2 * d)
    return total % 10 == 0


def _digits(text: str) -> str:
    return "".join(c for c in text if "0" <= c <= "9")


def _emails(text: str) -> list[tuple[str, int, int]]:
    """From every at sign the local part goes left as far as it can, not into an earlier match."""
    spans, free, at = [], 0, text.find("@")
    while at >= 0:
        start = at
        while start > free and text[start - 1] in LOCAL:
            start -= 1
        match = DOMAIN.match(text, at + 1) if start < at else None
        if match:
            spans.append(("email", start, match.end()))
            free = match.end()
        at = text.find("@", max(at + 1, free))
    return spans


def base_spans(text: str) -> list[tuple[str, int, int]]:
    """Spans of the base patterns by kind and start; linear in the text's length."""
    if not TRIGGER.search(text):
        return []
    spans = _emails(text)
    spans += [("ip", *m.span()) for m in IP.finditer(text) if all(len(x.lstrip("0")) <= 3 and int(x.lstrip("0") or 0) <= 255 for x in m[0].split("."))]
    for m in CARD.finditer(text):
        digits = _digits(m[0]) if m.end() - m.start() >= 16 else ""
        if 16 <= len(digits) <= 19 and luhn(digits):
            spans.append(("card", *m.span()))
    for m in PHONE.finditer(text):
        if 8 <= len(_digits(m[0])) <= 15:
            spans.append(("phone", *m.span()))
    return spans


# -- the network ---------------------------------------------------------------------------------


def characters(text: str) -> np.ndarray:
    """Classes of characters: printable ASCII by itself; other letters, white space, the rest."""
    codes = np.frombuffer(text.encode("utf-32-le", "replace"), np.uint32)
    out = np.where((codes >= 33) & (codes < 127), codes - 32, 0).astype(np.int16)
    return np.where(codes >= 127, 96, out)


CLASSES = 97


def _sigmoid(x: np.ndarray) -> np.ndarray:
    return 0.5 * (1 + np.tanh(0.5 * x))


class Network:
    """Embedding, one LSTM in either direction, label scores and transitions."""

    def __init__(self, weights: dict[str, np.ndarray] | None = None):
        if weights is None:
            rng = np.random.default_rng(SEED)
            weights = {"embed": rng.normal(0, 0.3, (CLASSES, EMBED)), "out": rng.normal(0, 0.2, (2 * HIDDEN, LABELS)), "bias": np.zeros(LABELS), "move": np.zeros((LABELS, LABELS))}
            for side in "fb":
                weights["w" + side] = rng.normal(0, 0.25, (EMBED + HIDDEN, 4 * HIDDEN))
                weights["c" + side] = np.concatenate((np.zeros(HIDDEN), np.ones(HIDDEN), np.zeros(2 * HIDDEN)))
        self.w = {k: np.asarray(v, np.float32) for k, v in weights.items()}
        #: An inside label follows only a begin or inside label of its kind.
        self.barred = np.zeros((LABELS, LABELS), np.float32)
        for kind in range(len(KINDS)):
            inside = 2 + 2 * kind
            self.barred[:, inside] = -1e4
            self.barred[[inside - 1, inside], inside] = 0
        self.first = np.where((np.arange(LABELS) > 0) & (np.arange(LABELS) % 2 == 0), -1e4, 0).astype(np.float32)

    def _lstm(self, x: np.ndarray, side: str, keep: list | None) -> np.ndarray:
        steps, n = x.shape[:2]
        h, c = np.zeros((n, HIDDEN), np.float32), np.zeros((n, HIDDEN), np.float32)
        w, bias = self.w["w" + side], self.w["c" + side]
        inputs = x @ w[:EMBED] + bias
        out = np.empty((steps, n, HIDDEN), np.float32)
        for t in range(steps) if side == "f" else range(steps - 1, -1, -1):
            z = inputs[t] + h @ w[EMBED:]
            gates = _sigmoid(z[:, : 3 * HIDDEN])
            i, f, o, g = gates[:, :HIDDEN], gates[:, HIDDEN : 2 * HIDDEN], gates[:, 2 * HIDDEN :], np.tanh(z[:, 3 * HIDDEN :])
            before, held = c, h
            c = f * c + i * g
            squashed = np.tanh(c)
            h = o * squashed
            out[t] = h
            if keep is not None:
                keep.append((t, i, f, o, g, before, held, squashed))
        return out

    def scores(self, codes: np.ndarray, keep: dict | None = None) -> np.ndarray:
        """Label scores, steps x windows x labels, of windows given as steps x windows."""
        x = self.w["embed"][codes]
        tape = {"f": [], "b": []} if keep is not None else {"f": None, "b": None}
        both = np.concatenate([self._lstm(x, s, tape[s]) for s in "fb"], 2)
        if keep is not None:
            keep |= {"x": x, "both": both, "tape": tape}
        return both @ self.w["out"] + self.w["bias"]

    def gradients(self, codes: np.ndarray, labels: np.ndarray) -> tuple[float, dict[str, np.ndarray]]:
        """Mean negative log likelihood per window under the CRF, and its gradient."""
        keep: dict = {}
        emit = self.scores(codes, keep)
        steps, n = codes.shape
        move = self.w["move"] + self.barred
        ahead = np.empty_like(emit)
        ahead[0] = emit[0] + self.first
        for t in range(1, steps):
            z = ahead[t - 1][:, :, None] + move
            top = z.max(1)
            ahead[t] = emit[t] + top + np.log(np.exp(z - top[:, None]).sum(1))
        top = ahead[-1].max(1)
        total = top + np.log(np.exp(ahead[-1] - top[:, None]).sum(1))
        d_emit, d_move = np.empty_like(emit), np.zeros_like(move)
        behind = np.zeros((n, LABELS), np.float32)
        rows = np.arange(n)
        for t in range(steps - 1, -1, -1):
            d_emit[t] = np.exp(ahead[t] + behind - total[:, None])
            if t:
                later = emit[t] + behind
                z = move + later[:, None, :]
                d_move += np.exp(np.minimum(ahead[t - 1][:, :, None] + z - total[:, None, None], 0)).sum(0)
                top = z.max(2)
                behind = top + np.log(np.exp(z - top[:, :, None]).sum(2))
        gold = self.first[labels[0]] + emit[0, rows, labels[0]]
        for t in range(steps):
            d_emit[t, rows, labels[t]] -= 1
            if t:
                gold = gold + move[labels[t - 1], labels[t]] + emit[t, rows, labels[t]]
                np.add.at(d_move, (labels[t - 1], labels[t]), -1)
        d_emit /= n
        grads = {"move": d_move / n, "out": keep["both"].reshape(-1, 2 * HIDDEN).T @ d_emit.reshape(-1, LABELS), "bias": d_emit.sum((0, 1))}
        d_both = d_emit @ self.w["out"].T
        d_x = np.zeros_like(keep["x"])
        for side, part in (("f", d_both[:, :, :HIDDEN]), ("b", d_both[:, :, HIDDEN:])):
            w = self.w["w" + side]
            d_w, d_bias = np.zeros_like(w), np.zeros_like(self.w["c" + side])
            d_h, d_c = np.zeros((n, HIDDEN), np.float32), np.zeros((n, HIDDEN), np.float32)
            for t, i, f, o, g, before, held, squashed in reversed(keep["tape"][side]):
                d_h = d_h + part[t]
                d_c = d_c + d_h * o * (1 - squashed**2)
                d_z = np.concatenate((d_c * g * i * (1 - i), d_c * before * f * (1 - f), d_h * squashed * o * (1 - o), d_c * i * (1 - g**2)), 1)
                d_w[:EMBED] += keep["x"][t].T @ d_z
                d_w[EMBED:] += held.T @ d_z
                d_bias += d_z.sum(0)
                d_x[t] += d_z @ w[:EMBED].T
                d_h, d_c = d_z @ w[EMBED:].T, d_c * f
            grads |= {"w" + side: d_w, "c" + side: d_bias}
        d_embed = np.zeros_like(self.w["embed"])
        np.add.at(d_embed, codes.ravel(), d_x.reshape(-1, EMBED))
        return float((total - gold).mean()), grads | {"embed": d_embed}

    def train(self, codes: np.ndarray, labels: np.ndarray, steps: int = FIT_STEPS) -> float:
        """Adam on batches of windows (windows x steps arrays); the last mean loss."""
        rng = np.random.default_rng(SEED)
        mean = {k: np.zeros_like(v) for k, v in self.w.items()}
        square = {k: np.zeros_like(v) for k, v in self.w.items()}
        loss = 0.0
        for step in range(1, steps + 1):
            pick = rng.integers(0, len(codes), FIT_BATCH)
            now, grads = self.gradients(codes[pick].T, labels[pick].T)
            loss = now if step == 1 else 0.95 * loss + 0.05 * now
            size = np.sqrt(sum(float((g**2).sum()) for g in grads.values()))
            rate = RATE * min(1.0, 2.0 * (1 - step / (steps + 1)))
            for k, g in grads.items():
                g = g * min(1.0, 5.0 / (size + 1e-9))
                mean[k] = 0.9 * mean[k] + 0.1 * g
                square[k] = 0.99 * square[k] + 0.01 * g * g
                self.w[k] = (self.w[k] - rate * mean[k] / (1 - 0.9**step) / (np.sqrt(square[k] / (1 - 0.99**step)) + 1e-8)).astype(np.float32)
        return loss

    def forward(self, emit: np.ndarray, score: np.ndarray | None, back: np.ndarray) -> np.ndarray:
        """One stretch of Viterbi steps: writes `back`, gives the scores of the last character's
        labels. `score` has those of the character before, None at the begin of a text's stretch."""
        move, begin = self.w["move"] + self.barred, 0
        if score is None:
            score, begin = (emit[0] + self.first).astype(np.float64), 1
        for t in range(begin, len(emit)):
            z = score[:, None] + move
            back[t] = z.argmax(0)
            score = z.max(0) + emit[t]
        return score

    @staticmethod
    def traced(back: np.ndarray, last: int) -> np.ndarray:
        labels = np.empty(len(back), np.int8)
        labels[-1] = last
        for t in range(len(back) - 1, 0, -1):
            labels[t - 1] = back[t, labels[t]]
        return labels

    def best_labels(self, emit: np.ndarray) -> np.ndarray:
        """Viterbi labels of one stretch (length x labels)."""
        back = np.zeros(emit.shape, np.int8)
        return self.traced(back, int(self.forward(emit, None, back).argmax()))

    # -- whole texts -----------------------------------------------------------------------------

    def stretches(self, text: str) -> list[tuple[int, int]]:
        """Starts of the first and last window of each stretch of windows that hold a trigger."""
        found: list[list[int]] = []
        last = max(0, -(-(len(text) - WINDOW) // STRIDE)) * STRIDE
        for m in TRIGGER.finditer(text):
            low = max(0, (m.start() - WINDOW) // STRIDE + 1) * STRIDE
            high = min(m.start() // STRIDE * STRIDE, last)
            if found and low <= found[-1][1] + STRIDE:
                found[-1][1] = max(found[-1][1], high)
            else:
                found.append([low, high])
        return [(a, b) for a, b in found]

    def spans(self, text: str) -> list[tuple[str, int, int]]:
        """Spans that the network finds in a whole text and that are written as their kind must be.

        They come from one labelling of every stretch, so they do not overlap.
        """
        return [span for first, last in self.stretches(text) for span in self._stretch(text, first, last)]

    def _stretch(self, text: str, first: int, last: int) -> list[tuple[str, int, int]]:
        """One Viterbi pass over a stretch of any length; scores are made for BATCH windows at a time."""
        n = min(len(text), last + WINDOW) - first
        count = (last - first) // STRIDE + 1
        back, score, inner = np.zeros((n, LABELS), np.int8), None, (WINDOW - STRIDE) // 2
        for low in range(0, count, BATCH):
            high = min(count, low + BATCH)
            begin, end = first + low * STRIDE, first + (high - 1) * STRIDE + WINDOW
            codes = np.zeros(end - begin, np.int16)
            part = characters(text[begin : min(end, first + n)])
            codes[: len(part)] = part
            starts = np.arange(high - low) * STRIDE
            emit = self.scores(codes[starts[:, None] + np.arange(WINDOW)].T)
            # The window in which a character stands most inside: its middle is nearest.
            where = np.arange(low * STRIDE + inner if low else 0, n if high == count else high * STRIDE + inner)
            own = np.clip((where - inner) // STRIDE, 0, count - 1)
            score = self.forward(emit[where - own * STRIDE, own - low], score, back[where[0] : where[-1] + 1])
        labels = self.traced(back, int(score.argmax()))
        spans, at = [], 0
        while at < len(labels):
            if labels[at] and labels[at] % 2:
                stop = at + 1
                while stop < len(labels) and labels[stop] == labels[at] + 1:
                    stop += 1
                spans += sound(KINDS[(labels[at] - 1) // 2], text, first + at, first + stop)
                at = stop
            else:
                at += 1
        return spans


def sound(kind: str, text: str, start: int, end: int) -> list[tuple[str, int, int]]:
    """The span without what its kind cannot begin or end with, if the rest can be of its kind."""
    edge = str.isalnum if kind == "email" else str.isdecimal
    while start < end and not edge(text[start]) and not (kind == "phone" and text[start] in "(+"):
        start += 1
    while start < end and not edge(text[end - 1]):
        end -= 1
    part, digits = text[start:end], _digits(text[start:end])
    cut = (start and text[start - 1].isalnum() and text[start].isalnum()) or (end < len(text) and text[end].isalnum() and part[-1:].isalnum())
    if cut:
        return []
    if kind == "email":
        fits = re.fullmatch(r"[\w.%+-]+ ?@ ?[\w-]+( ?\. ?[\w-]+)+", part)
    elif kind == "ip":
        parts = re.split(r"[^0-9]+", part)
        fits = re.fullmatch(r"[0-9]{1,3}([^0-9A-Za-z\s]{1,3}[0-9]{1,3}){3}", part) and all(int(x) <= 255 for x in parts)
    elif kind == "card":
        fits = 16 <= len(digits) <= 19 and luhn(digits) and re.fullmatch(r"[0-9]+([ ./_-][0-9]+)*", part)
    else:
        fits = 8 <= len(digits) <= 15 and re.fullmatch(r"[+(]?[0-9][0-9 ()./-]*[0-9]", part) and re.search(r"[ ()./-]", part)
    return [(kind, start, end)] if fits else []


# -- training ------------------------------------------------------------------------------------


def other_form(kind: str, written: str, rng: np.random.Generator) -> str:
    """Another written form of a span, with other digits."""
    pick = int(rng.integers(0, 4))
    if kind == "email":
        name = "".join(chr(97 + int(x)) for x in rng.integers(0, 26, int(rng.integers(2, 9))))
        return [written, name + written[written.index("@") :], written.replace("@", " @ "), written.replace("@", "@ ")][pick]
    if kind == "ip":
        parts = [str(int(x)) for x in rng.integers(0, 256, 4)]
        return [".", ".", "[.]", "-"][pick].join(parts)
    if kind == "card":
        body = "".join(str(int(x)) for x in (rng.integers(3, 7), *rng.integers(0, 10, 14)))
        digits = next(body + str(d) for d in range(10) if luhn(body + str(d)))
        return ["", " ", "-", "."][pick].join(digits[i : i + 4] for i in range(0, 16, 4))
    a, b, c = (int(rng.integers(*x)) for x in ((200, 1000), (200, 1000), (0, 10_000)))
    return [f"+1 ({a}) {b}-{c:04}", f"({a}) {b}-{c:04}", f"{a}-{b}-{c:04}", f"+{int(rng.integers(1, 99))} {a} {b} {c:04}"][pick]


def decoy(rng: np.random.Generator) -> str:
    """Numbers that are no personal data."""
    pick = int(rng.integers(0, 6))
    n = "".join(str(int(x)) for x in rng.integers(0, 10, 24))
    hexes = "".join("0123456789abcdef"[int(x)] for x in rng.integers(0, 16, int(rng.integers(8, 40))))
    return [n[:4], n[: int(rng.integers(1, 16))], f"20{n[:2]}-0{n[2]}-1{n[3]}", f"{n[0]}.{n[1]}.{n[2]}", hexes, f"{n[:2]},{n[2:5]}"][pick]


#: What may be personal data in a form that the base patterns do not know, to be judged by `sound`.
ALIKE = {
    "email": re.compile(r"[\w.%+-]+ ?@ ?[\w-]+(?: ?\. ?[\w-]+)+"),
    "ip": re.compile(r"[0-9]{1,3}(?:[^0-9A-Za-z\s]{1,3}[0-9]{1,3}){3}"),
    "card": re.compile(r"[0-9]+(?:[ ./_-][0-9]+)*"),
    "phone": re.compile(r"[+(]?[0-9][0-9 ()./-]{6,}[0-9]"),
}


def unknown(text: str) -> bool:
    """Whether a text holds what looks like personal data but has no label: not to be taught as none."""
    alike = [s for kind, p in ALIKE.items() for m in p.finditer(text) for s in sound(kind, text, *m.span())]
    return bool(apart(alike, base_spans(text)))


def windows_of(snippets: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Training windows: as they stand, and with forms and decoys for spans and between words."""
    rng = np.random.default_rng(SEED)
    codes, labels = [], []
    certain = [x for x in snippets if not unknown(x)]
    if any(base_spans(x) for x in certain):
        snippets = certain

    def drawn(kind: str, written: str) -> tuple[str | None, str]:
        """Another form of `kind`, or (one in four) a decoy of no kind."""
        return (None, decoy(rng)) if rng.random() < 0.25 else (kind, other_form(kind, written, rng))

    while len(codes) < FIT_WINDOWS:
        for text in snippets:
            change = len(codes) >= min(len(snippets), FIT_WINDOWS // 3)
            # Kind, text, and which stretch of the snippet it stands for.
            parts: list[tuple[str | None, str, int, int]] = []
            for kind, a, b in base_spans(text):
                replace = change and rng.random() < 0.6
                parts.append((*drawn(kind, text[a:b]), a, b) if replace else (kind, text[a:b], a, b))
            if change:
                gaps = [m.start() + 1 for m in re.finditer(r"[^\W\d] (?=[^\W\d])", text)]
                for at in rng.permutation(gaps)[: int(rng.integers(0, 3))].tolist():
                    kind, written = drawn(KINDS[int(rng.integers(0, 4))], "someone@mail.example.com")
                    parts += [(None, " ", at, at), (kind, written, at, at)]
            out, marks, at = "", [], 0
            for kind, written, a, b in sorted(parts, key=lambda x: x[2:]):
                if a < at:
                    continue
                out += text[at:a]
                if kind:
                    marks.append((kind, len(out), len(out) + len(written)))
                out += written
                at = b
            out += text[at:]
            if rng.random() < 0.3:
                # A text that ends soon after its last span.
                out = out[: max([e for _, _, e in marks], default=len(out)) + int(rng.integers(0, 40))]
            row = np.zeros(len(out), np.int64)
            for kind, a, b in marks:
                row[a:b] = 2 + 2 * KINDS.index(kind)
                row[a] = 1 + 2 * KINDS.index(kind)
            start = int(rng.integers(0, max(1, len(out) - WINDOW + 1)))
            code = characters(out)[start : start + WINDOW]
            row = row[start : start + WINDOW]
            if len(row) and row[0] and row[0] % 2 == 0:
                row[0] -= 1
            codes.append(np.pad(code, (0, WINDOW - len(code))))
            labels.append(np.pad(row, (0, WINDOW - len(row))))
            if len(codes) >= FIT_WINDOWS:
                break
    return np.array(codes), np.array(labels)


def snippets(docs: DataFrame, fit_docs: int = FIT_DOCS) -> list[str]:
    """Surroundings of triggers in about `fit_docs` documents, chosen by a hash of their text."""
    rate = min(1.0, fit_docs / max(1, docs.count()))
    chosen = docs.select("text").where(F.pmod(F.xxhash64("text"), F.lit(1 << 20)) < rate * (1 << 20))

    def run(batches):
        for batch in batches:
            found = []
            for text in batch.column(0):
                text = text.as_py() or ""
                at = 0
                for m in TRIGGER.finditer(text):
                    if m.start() >= at:
                        begin, at = max(at, m.start() - 60), m.start() + 100
                        # It ends far from digits and at signs, so as to cut no span in two.
                        while at < begin + LONGEST and TRIGGER.search(text, at - 16, at + 16):
                            at += 16
                        found.append(text[begin:at])
            yield pa.RecordBatch.from_arrays([pa.array(found, pa.string())], ["snippet"])

    rows = chosen.mapInArrow(tidy(run), "snippet string").distinct()
    return [r[0] for r in rows.orderBy(F.xxhash64("snippet"), "snippet").limit(FIT_WINDOWS).collect()]


def fit(docs: DataFrame) -> dict[str, np.ndarray] | None:
    """Weights trained on a bounded sample; None if the sample has nothing to train on."""
    known = snippets(docs)
    if not any(base_spans(x) for x in known):
        return None
    network = Network()
    network.train(*windows_of(known))
    return network.w


def joined(spans: list[tuple[str, int, int]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for k, a, b in spans)


def apart(found: list[tuple[str, int, int]], base: list[tuple[str, int, int]]) -> list[tuple[str, int, int]]:
    """The spans of `found` that meet none of `base`, by one search each."""
    base = sorted(base, key=lambda s: s[1])
    starts, reach = [s[1] for s in base], list(accumulate((s[2] for s in base), max))
    met = lambda s: (at := bisect_left(starts, s[2])) and reach[at - 1] > s[1]
    return [s for s in found if not met(s)]


def scan(docs: DataFrame) -> DataFrame:
    """Digest of every whole text: counts and hash of the base spans, and all spans.

    All spans are the base ones and those of the network that overlap none of them, by kind and
    start. A null text is empty. Rows are judged each by itself, so repeated rows agree.
    """
    weights = fit(docs)

    def run(batches):
        network = Network(weights) if weights is not None else None
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                base, whole = [], []
                for text in part.column(1).to_pylist():
                    own = base_spans(text or "")
                    more = apart(network.spans(text), own) if network and text else []
                    base.append(own)
                    whole.append(sorted(own + more, key=lambda s: (KINDS.index(s[0]), s[1])))
                yield pa.RecordBatch.from_arrays(
                    [part.column(0)]
                    + [pa.array([sum(s[0] == k for s in x) for x in base], pa.int64()) for k in KINDS]
                    + [pa.array([hashlib.sha256(joined(x).encode()).hexdigest() for x in base]), pa.array([joined(x) for x in whole])],
                    ["doc_id", *(f"n_{k}" for k in KINDS), "base_sha256", "spans"],
                )

    kind = docs.schema["doc_id"].dataType.simpleString()
    counts = ", ".join(f"n_{k} long" for k in KINDS)
    return docs.select("doc_id", "text").mapInArrow(tidy(run), f"doc_id {kind}, {counts}, base_sha256 string, spans string")
