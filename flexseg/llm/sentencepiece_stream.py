"""SentencePiece encoding and decoding by a streaming Viterbi search.

The lattice has a node for every boundary between characters and an edge for every vocabulary
piece. Only the last `longest piece` nodes can still be extended, so the search keeps a window of
that length. Whenever the backpointer paths of all nodes in the window meet in one boundary, the
ids up to it are committed and their nodes given up; memory never grows with the text.

Two kinds of model are read:

* unigram: an edge adds the piece's log score; the best sum wins.
* BPE: an edge from a path that ends in piece `u` along piece `t` is allowed only if merging the
  text `u + t` by the model's own priorities gives `[u, t]` again. Adjacent pairs being stable is
  the same as the whole sequence being what merging gives, so each node has exactly one survivor
  and the result equals the reference encoder's ids.

A batch of texts is searched in lanes that advance together, one character a step, with array
operations over all lanes. A lane is a stretch of a text of LANE characters or more that begins where
no piece can cross (before a space mark that follows something else), so its search needs nothing
from before. Nodes lie in a ring of RING boundaries (more for long pieces); every PANEL steps the meeting boundary of each
lane's open paths is found and what lies before it committed. A lane whose paths do not meet within
the ring, or that goes on when few others do, is finished by the same search over one text.

Characters outside the vocabulary become byte pieces (or the unknown id without byte fallback).
"""

from __future__ import annotations

import pickle
from collections.abc import Iterable, Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flexseg.llm.common import tidy

SPACE = "▁"
#: Penalty of an unknown character below the lowest piece score, as unigram models define it.
UNKNOWN_PENALTY = 10.0
#: Slots of each of two tables of pairs of pieces whose stability is known (8 bytes a slot).
PAIRS = 1 << 19
#: Characters of a lane at least, boundaries kept, steps between commits, lanes worth array steps.
LANE, RING, PANEL, FEW = 40, 128, 32, 12
#: Pairs of unknown stability that are tested one by one; more take array steps.
ALONE = 24
#: Bytes of text and ids that one step of encoding and of decoding take in, but for one row.
TEXT_STEP, IDS_STEP = 1 << 20, 1 << 19
_GOLD, _OTHER = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)
_SHIFT = np.uint64(64 - (PAIRS.bit_length() - 1))


class PieceModel:
    """Vocabulary, scores and search of one serialised SentencePiece model."""

    def __init__(self, serialized: bytes):
        from sentencepiece import sentencepiece_model_pb2 as schema

        proto = schema.ModelProto()
        proto.ParseFromString(serialized)
        spec = proto.normalizer_spec
        if spec.precompiled_charsmap or spec.remove_extra_whitespaces or not spec.escape_whitespaces:
            raise ValueError("only models with identity normalisation are supported")
        self.bpe = proto.trainer_spec.model_type == schema.TrainerSpec.BPE
        self.dummy_prefix = spec.add_dummy_prefix
        self.pieces = [p.piece for p in proto.pieces]
        self.ids = {p.piece: i for i, p in enumerate(proto.pieces) if p.type in (1, 4)}
        self.scores = [p.score for p in proto.pieces]
        self.byte_ids = {int(p.piece[3:5], 16): i for i, p in enumerate(proto.pieces) if p.type == 6}
        self.unknown = next(i for i, p in enumerate(proto.pieces) if p.type == 2)
        #: What each id adds to a decoded text: control pieces nothing, byte pieces one byte.
        self.written = [b"" if p.type == 3 else p.piece.replace(SPACE, " ").encode() for p in proto.pieces]
        self.written[self.unknown] = " ⁇ ".encode()
        for byte, at in self.byte_ids.items():
            self.written[at] = bytes((byte,))
        self.longest = max(map(len, self.ids))
        self.ring = 1 << (max(RING, PANEL + 4 * self.longest) - 1).bit_length()
        self.floor = min(self.scores[i] for i in self.ids.values()) - UNKNOWN_PENALTY
        # Every suffix of a piece, with the piece's id or -1: lengthening to the left stops at a miss.
        self.suffixes: dict[str, int] = {}
        for piece in self.ids:
            for i in range(1, len(piece)):
                self.suffixes.setdefault(piece[i:], -1)
        self.traces = {p: self._trace(p) for p in self.ids} if self.bpe else {}
        for piece, at in self.ids.items():
            self.suffixes[piece] = at if not self.bpe or self.traces[piece][-1][1] == piece else -1
        inner = {p[i : i + 2] for p in self.ids for i in range(len(p) - 1)}
        #: Whether no piece holds a space mark after something else, so that texts can be cut there.
        self.cuts = not any(x[1] == SPACE and x[0] != SPACE for x in inner)
        self._extend = self._extend_bpe if self.bpe else self._extend_scores
        self._tables()

    def _tables(self) -> None:
        """The arrays of the search in lanes: alphabet, suffix trie as a double array, pair slots.

        A token is a piece's id or, for a single character that is no piece, len(pieces) + its
        code; code 0 stands for characters in no piece, and its token for the begin of a lane too.
        """
        alphabet = sorted({c for p in self.suffixes for c in p})
        self.code = np.zeros(0x110000, np.uint16 if len(alphabet) < 0xFFFF else np.int32)
        self.code[[ord(c) for c in alphabet]] = np.arange(1, len(alphabet) + 1)
        self.chars = ["", *alphabet]
        self.tokens = len(self.pieces) + len(self.chars)
        code = {c: i for i, c in enumerate(self.chars)}
        children: dict[str, list[str]] = {}
        for suffix in self.suffixes:
            children.setdefault(suffix[1:], []).append(suffix)
        # Slots of a node's children start at its base plus their codes; wide nodes are laid first.
        size = 2 * len(self.suffixes) + 2 * len(self.chars) + 2
        base, check, value = np.zeros(size, np.int32), np.full(size, -1, np.int32), np.full(size, -1, np.int32)
        taken, starts, first = np.zeros(size, bool), {"": 0}, len(self.chars)
        taken[:first] = True
        alone = [p for p, own in children.items() if p and len(own) == 1]
        for parent in sorted((p for p, own in children.items() if p and len(own) > 1), key=lambda p: -len(children[p])):
            codes = np.array([code[x[0]] for x in children[parent]])
            low = int(codes.min())
            while True:
                free = first + np.flatnonzero(~taken[first : first + 512])
                fits = ~taken[free[:, None] + (codes - low)].any(1)
                if fits.any():
                    break
                first += 256
            starts[parent] = int(free[fits.argmax()]) - low
            taken[starts[parent] + codes] = True
        for parent, at in zip(alone, np.flatnonzero(~taken).tolist()):
            starts[parent] = at - code[children[parent][0][0]]
        slot = {"": 0} | {x: starts[p] + code[x[0]] for p, own in children.items() for x in own}
        for parent, own in children.items():
            base[slot[parent]] = starts[parent]
            at = [slot[x] for x in own]
            check[at], value[at] = slot[parent], [self.suffixes[x] for x in own]
        self.base, self.check, self.value = base, check, value
        self.root = np.array([0, *(slot[c] for c in alphabet)], np.int32)
        #: The token of each single character.
        self.single = np.array([len(self.pieces), *(self.suffixes[c] if self.suffixes[c] >= 0 else len(self.pieces) + code[c] for c in alphabet)], np.int32)
        self._merges(code)
        self._forget()
        self.written_pieces = pa.array(self.written, pa.binary())
        self.byte_row = np.array([self.byte_ids.get(b, self.unknown) for b in range(256)], np.int32)
        self.score = np.array([*self.scores, *[self.floor] * len(self.chars)])

    def _forget(self) -> None:
        #: Two tables of pairs of tokens, each as one number with its stability in the last bit; a
        #: pair whose slot of the first is taken goes to the second, where the latest one stays.
        self.known, self.spare = np.full(PAIRS, -1, np.int64), np.full(PAIRS, -1, np.int64)

    def __getstate__(self) -> dict:
        return {k: v for k, v in self.__dict__.items() if k not in ("known", "spare", "_extend")}

    def __setstate__(self, state: dict) -> None:
        self.__dict__ |= state
        self._extend = self._extend_bpe if self.bpe else self._extend_scores
        self._forget()

    def _merges(self, code: dict[str, int]) -> None:
        """For every token how merging makes it from characters, and what two symbols merge into.

        Step i of a token has the score of its next merge and its first and last symbol then.
        """
        names = {p: i for i, p in enumerate(self.pieces) if p in self.ids} | {c: int(t) for c, t in zip(self.chars[1:], self.single[1:])}
        steps, at, lowest = [], [0], -np.inf
        for token, text in enumerate([*self.pieces, *self.chars]):
            own = self.traces.get(text) or [(lowest, text, text)]
            steps += [(x, names[a], names[b]) for x, a, b in own] if names.get(text) == token else [(lowest, len(self.pieces), len(self.pieces))]
            at.append(len(steps))
        del self.traces
        self.step_of = np.array(at[:-1], np.int64)
        self.next_score = np.array([x[0] for x in steps])
        self.first_symbol, self.last_symbol = (np.array([x[k] for x in steps], np.int64) for k in (1, 2))
        joins = {names[p[:i]] * self.tokens + names[p[i:]]: self.scores[t] for p, t in self.ids.items() for i in range(1, len(p)) if p[:i] in names and p[i:] in names}
        self.joins = np.array(sorted(joins) or [-1], np.int64)
        self.join_score = np.array([joins.get(int(k), lowest) for k in self.joins])

    def _apart_alone(self, pair: int) -> bool:
        """The same as `_apart` for one pair."""
        a, b = self.written_as(pair // self.tokens), self.written_as(pair % self.tokens)
        if not a or not b:
            return True
        parts, border, get, scores = list(a + b), len(a), self.ids.get, self.scores
        while True:
            best, place = -np.inf, -1
            for i in range(len(parts) - 1):
                at = get(parts[i] + parts[i + 1])
                if at is not None and scores[at] > best:
                    best, place = scores[at], i
            if place < 0:
                return True
            if len(parts[place]) + sum(map(len, parts[:place])) == border:
                return False
            parts[place : place + 2] = [parts[place] + parts[place + 1]]

    def _apart(self, pair: np.ndarray) -> np.ndarray:
        """Whether merging the texts of two tokens gives the two again, for distinct pairs.

        The merges within each side go by score as they would alone; the pair is stable if the
        symbols that touch never have a better merge than both sides' next ones.
        """
        left, right = self.step_of.take(pair // self.tokens), self.step_of.take(pair % self.tokens)
        out, open_ = np.ones(len(pair), np.int64), np.arange(len(pair))
        while len(open_):
            own, other = self.next_score.take(left), self.next_score.take(right)
            touching = self.last_symbol.take(left) * self.tokens + self.first_symbol.take(right)
            at = np.minimum(np.searchsorted(self.joins, touching), len(self.joins) - 1)
            across = np.where(self.joins.take(at) == touching, self.join_score.take(at), -np.inf)
            # Of equal scores the leftmost pair merges first.
            crossed = (across > own) & (across >= other) & (across > -np.inf)
            out[open_[crossed]] = 0
            ahead = own >= other
            goes = np.flatnonzero(~crossed & (np.maximum(own, other) > -np.inf))
            left, right = (left + ahead).take(goes), (right + ~ahead).take(goes)
            open_ = open_.take(goes)
        return out

    # -- normalisation ---------------------------------------------------------------------

    def escaped(self, text: str) -> str:
        text = text.replace(" ", SPACE)
        return SPACE + text if self.dummy_prefix and text else text

    # -- merging of one short string, for the stability test only ---------------------------

    def _trace(self, text: str) -> list[tuple[float, str, str]]:
        """Merging of a text step by step: score of the next merge, first and last symbol."""
        parts, get, scores = list(text), self.ids.get, self.scores
        out = []
        while True:
            best, place = -np.inf, -1
            for i in range(len(parts) - 1):
                at = get(parts[i] + parts[i + 1])
                if at is not None and scores[at] > best:
                    best, place = scores[at], i
            out.append((best, parts[0], parts[-1]))
            if place < 0:
                return out
            parts[place : place + 2] = [parts[place] + parts[place + 1]]

    def written_as(self, token: int) -> str:
        return self.pieces[token] if token < len(self.pieces) else self.chars[token - len(self.pieces)]

    def fits(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Whether each pair of neighbouring tokens is stable; 1 or 0."""
        pair = left.astype(np.int64) * self.tokens + right
        at = ((pair.view(np.uint64) * _GOLD) >> _SHIFT).view(np.int64)
        found = self.known.take(at)
        out = found & 1
        miss = np.flatnonzero(found >> 1 != pair)
        if len(miss):
            pair = pair.take(miss)
            found = self.spare.take((pair.view(np.uint64) * _OTHER) >> _SHIFT)
            out[miss] = found & 1
            new = np.flatnonzero(found >> 1 != pair)
            if len(new):
                miss, pair = miss.take(new), pair.take(new)
                pair, first, where = np.unique(pair, return_index=True, return_inverse=True)
                stable = self._apart(pair) if len(pair) > ALONE else np.array([self._apart_alone(x) for x in pair.tolist()], np.int64)
                out[miss] = stable[where]
                at, pair = at[miss[first]], pair << 1 | stable
                free = self.known[at] < 0
                self.known[at[free]] = pair[free]
                self.spare[((pair[~free].view(np.uint64) >> np.uint64(1)) * _OTHER) >> _SHIFT] = pair[~free]
        return out

    def stable(self, left: str, right: str) -> bool:
        """The same for the texts of one pair, over the same slots."""
        a, b = (self.ids.get(x, -1) if len(x) > 1 else int(self.single[self.code[ord(x)]]) for x in (left, right))
        return bool(self.fits(np.array([a]), np.array([b]))[0])

    # -- the search ------------------------------------------------------------------------

    def _extend_bpe(self, text: str, back: list[int], ends: list[str | None]) -> None:
        """Adds the boundaries of `text` that `back` lacks; `ends`: the last piece of each path."""
        suffix, stable, known = self.suffixes.get, self.stable, {}
        for end in range(len(back), len(text) + 1):
            begin = end - 1
            piece = text[begin:end]
            at = suffix(piece)
            while at is not None:
                if at >= 0:
                    left = ends[begin]
                    fits = left is None or known.get((left, piece))
                    if fits is None:
                        fits = known[left, piece] = stable(left, piece)
                    if fits:
                        break
                begin -= 1
                if begin < 0:
                    at = None
                    break
                piece = text[begin:end]
                at = suffix(piece)
            if at is None:
                begin = end - 1
                piece = text[begin:end]
            back.append(begin)
            ends.append(piece)

    def _extend_scores(self, text: str, back: list[int], best: list[float]) -> None:
        """The same for additive scores; `best`: the score of each boundary's best path."""
        suffix, scores = self.suffixes.get, self.scores
        for end in range(len(back), len(text) + 1):
            start, value = end - 1, None
            begin = end - 1
            while begin >= 0:
                at = suffix(text[begin:end])
                if at is None or at < 0 and begin == end - 1:
                    if begin == end - 1:
                        value = best[begin] + self.floor
                    if at is None:
                        break
                elif at >= 0 and (value is None or best[begin] + scores[at] > value):
                    value, start = best[begin] + scores[at], begin
                begin -= 1
            back.append(start)
            best.append(value)

    def stream(self, chunks: Iterable[str], begun: tuple[str, list[int], list] | None = None) -> Iterator[str]:
        """Pieces (known ones, or single unknown characters) of a text that comes in chunks.

        `begun` has characters already searched, the backpointers of their boundaries and what
        `_extend` keeps of each.
        """
        window = 4 * self.longest
        text, back, state = begun or ("", [0], [None if self.bpe else 0.0])
        for chunk in chunks:
            for at in range(0, len(chunk), window):
                text += chunk[at : at + window]
                self._extend(text, back, state)
                if len(text) >= window:
                    # A path keeps its last piece before the meeting point: the stability test
                    # of what follows needs it.
                    bound = self._meeting(back)
                    bound = back[bound] if self.bpe else bound
                    if bound:
                        yield from self._walk(text, back, bound)
                        text = text[bound:]
                        back = [max(0, x - bound) for x in back[bound:]]
                        state = state[bound:]
        yield from self._walk(text, back, len(text))

    def _meeting(self, back: list[int]) -> int:
        """The last boundary through which the paths of all boundaries still open run."""
        last = len(back) - 1
        paths = set(range(max(0, last - self.longest + 1), last + 1))
        while len(paths) > 1:
            top = max(paths)
            paths.remove(top)
            paths.add(back[top])
        return paths.pop()

    @staticmethod
    def _walk(text: str, back: list[int], end: int) -> list[str]:
        found = []
        while end > 0:
            found.append(text[back[end] : end])
            end = back[end]
        return found[::-1]

    def piece_ids(self, pieces: Iterable[str]) -> list[int]:
        out: list[int] = []
        after_unknown = False
        for piece in pieces:
            at = self.ids.get(piece)
            if at is not None:
                out.append(at)
            elif self.byte_ids:
                out.extend(self.byte_ids[b] for b in piece.encode("utf-8", "replace"))
            elif not after_unknown:
                out.append(self.unknown)
            after_unknown = at is None
        return out

    # -- the search in lanes -----------------------------------------------------------------

    def _lanes(self, text: np.ndarray, starts: np.ndarray, lengths: np.ndarray, out: np.ndarray) -> None:
        """Writes the token of every piece of the lanes of `text` at its last character in `out`."""
        order = np.argsort(-lengths, kind="stable")
        begin, length = starts[order], lengths[order]
        n, ring, mask = len(order), self.ring, self.ring - 1
        # Of each boundary in the ring: the last token of its path, that token's length, its score,
        # and the code of the character before it.
        last, size = np.empty((ring, n), np.int32), np.zeros((ring, n), np.uint16)
        best, codes = None if self.bpe else np.zeros((ring, n)), np.zeros((ring, n), self.code.dtype)
        last[0], done = len(self.pieces), np.zeros(n, np.int64)
        running = n - np.searchsorted(length[::-1], np.arange(int(length[0]) + 2), "left")
        step = self._step_bpe if self.bpe else self._step_scores
        end, at_panel = 0, n
        while end < length[0]:
            end += 1
            active = int(running[end])
            row = end & mask
            codes[row, :active] = self.code.take(text.take(begin[:active] + (end - 1)))
            step(end, active, codes, last, size, best)
            if end % PANEL and end < length[0]:
                continue
            self._commit(end, at_panel, begin, length, last, size, done, out)
            at_panel = int(running[end + 1])
            late = np.flatnonzero(end - done[:at_panel] > ring - PANEL - self.longest)
            if at_panel < FEW:
                late = np.arange(at_panel)
            for i in late.tolist():
                self._finish(text, int(begin[i]), int(length[i]), int(done[i]), end, last[:, i], size[:, i], best if best is None else best[:, i], out)
            if len(late) == at_panel:
                return
            if len(late):
                keep = np.ones(n, bool)
                keep[late] = False
                keep[at_panel:] = False
                begin, length, done = begin[keep], length[keep], done[keep]
                last, size, codes = (np.ascontiguousarray(x[:, keep]) for x in (last, size, codes))
                best = best if best is None else np.ascontiguousarray(best[:, keep])
                n = at_panel = len(begin)
                running = n - np.searchsorted(length[::-1], np.arange(int(length[0]) + 2), "left")

    def _finish(self, text, begin, length, done, end, last, size, best, out) -> None:
        """The rest of one lane, from its state in the ring after `end` steps.

        Boundaries that are on no open path keep their state too: a path that reached one of them
        from before the committed boundary must not be found anew from after it.
        """
        written = text[begin + done : begin + length].tobytes().decode("utf-32-le")
        rows = np.arange(done, end + 1) & (self.ring - 1)
        back = [max(0, j - x) for j, x in enumerate(size[rows].tolist())]
        state = [self.written_as(x) or None for x in last[rows].tolist()] if best is None else best[rows].tolist()
        at = begin + done - 1
        for piece in self.stream((written[end - done :],), (written[: end - done], back, state)):
            at += len(piece)
            known = self.ids.get(piece)
            out[at] = self.single[self.code[ord(piece)]] if known is None else known

    def _step_bpe(self, end, active, codes, last, size, best) -> None:
        """The one piece by which each lane's path reaches the boundary `end`, shortest tried first."""
        mask, row = self.ring - 1, end & (self.ring - 1)
        own = codes[row, :active]
        to_last, to_size = last[row], size[row]
        to_last[:active], to_size[:active] = self.single.take(own), 1
        lanes = np.flatnonzero(own)
        node = self.root.take(own.take(lanes))
        for k in range(1, min(self.longest, end) + 1):
            token = self.value.take(node)
            at = np.flatnonzero(token >= 0)
            open_ = None
            if len(at):
                token, where = token.take(at), lanes.take(at)
                good = np.flatnonzero(self.fits(last[(end - k) & mask].take(where), token))
                if len(good):
                    where = where.take(good)
                    to_last[where], to_size[where] = token.take(good), k
                    open_ = np.ones(len(lanes), bool)
                    open_[at.take(good)] = False
            if k == end or k == self.longest:
                return
            below = self.base.take(node) + codes[(end - k) & mask].take(lanes)
            goes = self.check.take(below) == node
            if open_ is not None:
                goes &= open_
            goes = np.flatnonzero(goes)
            if not len(goes):
                return
            lanes, node = lanes.take(goes), below.take(goes)

    def _step_scores(self, end, active, codes, last, size, best) -> None:
        """The same by the best sum of scores; of equal sums the shortest piece stays."""
        mask, row = self.ring - 1, end & (self.ring - 1)
        own = codes[row, :active]
        to_last, to_size, to_best = last[row], size[row], best[row]
        to_last[:active], to_size[:active] = self.single.take(own), 1
        to_best[:active] = best[(end - 1) & mask, :active] + self.score.take(to_last[:active])
        lanes = np.flatnonzero(own)
        node = self.root.take(own.take(lanes))
        for k in range(2, min(self.longest, end) + 1):
            below = self.base.take(node) + codes[(end - k + 1) & mask].take(lanes)
            goes = np.flatnonzero(self.check.take(below) == node)
            if not len(goes):
                return
            lanes, node = lanes.take(goes), below.take(goes)
            token = self.value.take(node)
            at = np.flatnonzero(token >= 0)
            token, where = token.take(at), lanes.take(at)
            total = best[(end - k) & mask].take(where) + self.score.take(token)
            good = np.flatnonzero(total > to_best.take(where))
            where = where.take(good)
            to_last[where], to_size[where], to_best[where] = token.take(good), k, total.take(good)

    def _commit(self, end, n, begin, length, last, size, done, out) -> None:
        """Commits the lanes' pieces up to the boundary that all their open paths cross.

        A finished lane has one open path. A boundary on open paths is a meeting one if no
        piece of theirs reaches over it and none begins among the boundaries still open.
        """
        mask = self.ring - 1
        top = np.minimum(length[:n], end)
        ended = length[:n] <= end
        lowest = int(done[:n].min())
        alive = np.zeros((self.ring, n), bool)
        flat = alive.reshape(-1)
        reach, meeting = top.copy(), np.full(n, -1, np.int64)
        opened = np.where(ended, top, end - self.longest + 1)
        some_ended = bool(ended.any())
        for v in range(end, lowest, -1):
            row = v & mask
            here = alive[row]
            if v > end - self.longest:
                here |= ~ended
            if some_ended:
                here |= ended & (top == v)
            if v <= end - self.longest + 1 or some_ended:
                met = (meeting < 0) & (reach >= v) & here & (opened >= v)
                meeting[met] = v
            on = np.flatnonzero(here)
            back = v - size[row].take(on).astype(np.int64)
            flat[(back & mask) * n + on] = True
            reach[on] = np.minimum(reach.take(on), back)
        meeting = np.maximum(meeting, done[:n])
        for v in range(lowest + 1, end + 1):
            row = v & mask
            on = np.flatnonzero(alive[row] & (done[:n] < v) & (meeting >= v))
            out[begin.take(on) + (v - 1)] = last[row].take(on)
        done[:n] = meeting

    def _cut(self, text: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Starts and lengths of lanes: whole texts, cut where no piece can cross."""
        starts = offsets[:-1]
        if self.cuts:
            mark = text == ord(SPACE)
            free = np.flatnonzero(mark[1:] & ~mark[:-1]) + 1
            _, first = np.unique(free // LANE, return_index=True)
            starts = np.unique(np.concatenate((starts, free[first])))
        else:
            starts = np.unique(starts)
        starts = starts[starts < len(text)]
        return starts, np.diff(np.append(starts, len(text)))

    def encode_texts(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Offsets and ids of whole texts; null and empty ones have none."""
        texts = pc.replace_substring(pc.fill_null(texts.cast(pa.string()), ""), " ", SPACE)
        if self.dummy_prefix:
            texts = pc.if_else(pc.equal(texts, ""), "", pc.binary_join_element_wise(SPACE, texts, ""))
        offsets = np.concatenate(([0], np.cumsum(pc.utf8_length(texts).to_numpy(zero_copy_only=False).astype(np.int64))))
        if not offsets[-1]:
            return np.zeros(len(texts) + 1, np.int32), np.zeros(0, np.int32)
        raw, bounds = texts.buffers()[2], np.frombuffer(texts.buffers()[1], np.int32)[texts.offset : texts.offset + len(texts) + 1]
        text = np.frombuffer(raw[bounds[0] : bounds[-1]].to_pybytes().decode().encode("utf-32-le"), np.uint32)
        out = np.full(len(text), -1, np.int32)
        self._lanes(text, *self._cut(text, offsets), out)
        at = np.flatnonzero(out >= 0)
        ids = out.take(at)
        ends = np.searchsorted(at, offsets)
        strange = ids >= len(self.pieces)
        if not strange.any():
            return ends.astype(np.int32), ids
        if not self.byte_ids:
            # A run of unknown characters of one text is one unknown id.
            begins = np.zeros(len(ids) + 1, bool)
            begins[ends] = True
            ids[strange] = self.unknown
            stays = ~strange | begins[:-1]
            stays[1:] |= ~strange[:-1]
            return np.concatenate(([0], np.cumsum(stays)))[ends].astype(np.int32), ids[stays]
        symbols = text.take(at[strange])
        written = symbols.tobytes().decode("utf-32-le").encode()
        counts = np.ones(len(ids), np.int64)
        counts[strange] = 1 + (symbols >= 0x80) + (symbols >= 0x800) + (symbols >= 0x10000)
        wide = np.repeat(ids, counts)
        wide[np.repeat(strange, counts)] = self.byte_row[np.frombuffer(written, np.uint8)]
        return np.concatenate(([0], np.cumsum(counts)))[ends].astype(np.int32), wide

    def encode(self, text: str | None) -> list[int]:
        return self.encode_texts(pa.array([text], pa.string()))[1].tolist()

    def decode_ids(self, offsets: np.ndarray, ids: np.ndarray) -> pa.Array:
        """Texts of lists of ids: runs of byte pieces are read as UTF-8, the dummy prefix is taken off."""
        lists = pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), self.written_pieces.take(pa.array(ids)))
        texts = pc.binary_join(lists, pa.scalar(b"", pa.binary()))
        try:
            texts = texts.cast(pa.string())
        except pa.ArrowInvalid:
            texts = pa.array([x.decode("utf-8", "replace") for x in texts.to_pylist()], pa.string())
        if self.dummy_prefix:
            texts = pc.if_else(pc.starts_with(texts, " "), pc.utf8_slice_codeunits(texts, 1), texts)
        return texts

    def decode(self, ids: Iterable[int]) -> str:
        ids = np.array(list(ids), np.int32)
        return self.decode_ids(np.array([0, len(ids)]), ids)[0].as_py()


@lru_cache(maxsize=2)
def load(serialized: bytes) -> PieceModel:
    return PieceModel(serialized)


@lru_cache(maxsize=2)
def packed(serialized: bytes) -> bytes:
    """A model with its tables, made once on the driver, as workers read it."""
    return pickle.dumps(load(serialized))


@lru_cache(maxsize=1)
def unpacked(tables: bytes) -> PieceModel:
    return pickle.loads(tables)


def _parts(batch: pa.RecordBatch, sizes: np.ndarray, step: int) -> Iterator[pa.RecordBatch]:
    """Slices of a batch whose sizes add up to `step` at most, or of one row."""
    ends, at = np.cumsum(sizes), 0
    while at < batch.num_rows:
        before = ends[at - 1] if at else 0
        stop = max(at + 1, int(np.searchsorted(ends, before + step, "right")))
        yield batch.slice(at, stop - at)
        at = stop


def encode(docs: DataFrame, model: bytes, text: str = "text", keep: tuple[str, ...] = ("doc_id",), check: bool = False) -> DataFrame:
    """`keep` columns and `ids` (array<int>) of every whole text.

    Null and empty texts have no ids. `check` adds `round_trip`: whether decoding the ids gives
    the text again (it can fail only for texts that hold the space mark itself). Rows are
    independent, so repeated rows, ties and extra columns change nothing.
    """
    wanted = docs.select(*[F.col(c) for c in keep], F.col(text).alias("__text"))
    fields = ", ".join(f"`{c}` {t}" for c, t in wanted.select(*keep).dtypes)
    schema = f"{fields}, ids array<int>" + (", round_trip boolean" if check else "")
    tables = packed(model)

    def run(batches):
        own = unpacked(tables)
        for batch in batches:
            lengths = pc.fill_null(pc.binary_length(batch.column(len(keep))), 0).to_numpy(zero_copy_only=False)
            for part in _parts(batch, lengths, TEXT_STEP):
                texts = part.column(len(keep))
                offsets, ids = own.encode_texts(texts)
                columns = [*part.columns[: len(keep)], pa.ListArray.from_arrays(pa.array(offsets), pa.array(ids))]
                if check:
                    columns.append(pc.equal(own.decode_ids(offsets, ids), pc.fill_null(texts.cast(pa.string()), "")))
                yield pa.RecordBatch.from_arrays(columns, [*keep, "ids", *["round_trip"] * check])

    return wanted.mapInArrow(tidy(run), schema)


def decode(rows: DataFrame, model: bytes, ids: str = "ids", keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """`keep` columns and `text` of every row's ids; null ids give an empty text."""
    wanted = rows.select(*[F.col(c) for c in keep], F.coalesce(F.col(ids), F.array().cast("array<int>")).alias("__ids"))
    fields = ", ".join(f"`{c}` {t}" for c, t in wanted.select(*keep).dtypes)
    tables = packed(model)

    def run(batches):
        own = unpacked(tables)
        for batch in batches:
            lengths = pc.list_value_length(batch.column(len(keep))).to_numpy(zero_copy_only=False)
            for part in _parts(batch, lengths, IDS_STEP):
                lists = part.column(len(keep))
                offsets = np.concatenate(([0], np.cumsum(pc.list_value_length(lists).to_numpy(zero_copy_only=False))))
                texts = own.decode_ids(offsets, lists.flatten().to_numpy(zero_copy_only=False))
                yield pa.RecordBatch.from_arrays([*part.columns[: len(keep)], texts], [*keep, "text"])

    return wanted.mapInArrow(tidy(run), f"{fields}, text string")


def read_model(path: str) -> bytes:
    """The model file, read on the driver; executors get its bytes."""
    with open(path, "rb") as file:
        return file.read()
