"""Language identification by rank-order profiles of character n-grams.

A profile lists the most frequent n-grams (n = 1, 2, 3; words padded with one blank) of a
language in order of count. A document's own most frequent n-grams are compared with each
profile: every n-gram costs the distance between its two places, or the profile's length if the
profile lacks it. The language with the smallest total wins.

Profiles are fitted on all labelled rows that are not held out; predictions read whole texts.
"""

from __future__ import annotations

import sys
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from flexseg.llm.common import tidy

#: Places in a profile.
PLACES = 300
#: Code points of text handled in one vector step, and languages that may be named.
STEP, MOST_LANGUAGES = 1 << 18, 10_000
#: Rejection: likeness to the nearest profile below which a text is in none of the languages, if
#: no documents say more; and the numbers of words to which the documents that do are also cut, as
#: short texts are rare and less alike.
REJECT_BELOW, CUTS = 0.02, (1, 2, 4, 8, 16, 32, 64, 128)
#: Lower ends of the classes of a text's length in code points, scores that a class needs, and how
#: far below the lowest hundredth of its scores the limit lies, in distances of that to the middle.
LENGTHS, ENOUGH, MARGIN = (0, 12, 25, 50, 100, 200, 400, 800, 3_200), 40, 1.5

UNDETERMINED = "und"


@lru_cache(maxsize=1)
def _folds() -> tuple[np.ndarray, np.ndarray]:
    """For every code point: its lower case if a letter, else a blank; and whether a letter."""
    fold = np.full(sys.maxunicode + 1, 32, np.int64)
    for at in range(sys.maxunicode + 1):
        c = chr(at)
        if c.isalpha():
            low = c.lower()
            fold[at] = ord(low) if len(low) == 1 else at
    return fold, fold != 32


def _grams(text: str) -> Iterator[np.ndarray]:
    """Codes of the n-grams of a text, up to three code points of 21 bits each, step by step.

    The last two characters go on into the next step, so steps cut no n-gram in two.
    """
    fold, _ = _folds()
    carry = np.array([32])
    for at in range(0, len(text), STEP):
        chars = fold[np.frombuffer(text[at : at + STEP].encode("utf-32-le", "replace"), np.uint32)]
        if at + STEP >= len(text):
            chars = np.append(chars, 32)
        chars = chars[(chars != 32) | (np.append(carry[-1:], chars[:-1]) != 32)]
        row, old = np.concatenate((carry, chars)), len(carry)
        two = (row[:-1] << 21) | row[1:]
        three = (two[:-1] << 21) | row[2:]
        # A blank within an n-gram would join two words.
        yield np.concatenate((chars[chars != 32], two[old - 1 :], three[max(0, old - 2) :][row[1:-1][max(0, old - 2) :] != 32]))
        carry = row[-2:]


def _counts(text: str) -> tuple[np.ndarray, np.ndarray]:
    """n-grams of a whole text with their counts; long texts are counted in steps."""
    codes, counts = np.empty(0, np.int64), np.empty(0, np.int64)
    for found in _grams(text):
        more, n = np.unique(found, return_counts=True)
        if not len(codes):
            codes, counts = more, n
            continue
        codes, where = np.unique(np.concatenate((codes, more)), return_inverse=True)
        counts = np.bincount(where, np.concatenate((counts, n)), len(codes)).astype(np.int64)
    return codes, counts


def _ranked(codes: np.ndarray, counts: np.ndarray, places: int) -> np.ndarray:
    """The most frequent codes, by count and then code."""
    if len(codes) > places:
        least = np.partition(counts, len(counts) - places)[len(counts) - places]
        few = counts >= least
        codes, counts = codes[few], counts[few]
    return codes[np.lexsort((codes, -counts))][:places]


def held_out(doc_id: str = "doc_id"):
    """Documents that profiles never learn from."""
    return F.coalesce(F.pmod(F.crc32(F.col(doc_id).cast("string")), F.lit(4)) == 2, F.lit(False))


def _known(docs: DataFrame) -> DataFrame:
    """lang and text of all labelled documents that are not held out."""
    return docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull() & ~held_out()).select("lang", "text")


def fit(docs: DataFrame, places: int = PLACES) -> dict[str, list[int]]:
    """Profiles of the languages named in `lang`, from text and lang of all rows not held out.

    Rows with a null lang or text are not used; without any labelled row there are no profiles.
    What reaches the driver is `places` rows per language.
    """
    known = _known(docs)
    langs = [r["lang"] for r in known.select("lang").distinct().limit(MOST_LANGUAGES + 1).collect()]
    if len(langs) > MOST_LANGUAGES:
        raise ValueError(f"lang names more than {MOST_LANGUAGES} languages; profiles of so many would not fit the driver")
    if not langs:
        return {}

    def count(batches):
        for batch in batches:
            texts = batch.column(1).to_pylist()
            langs = batch.column(0).to_pylist()
            for lang in sorted(set(langs)):
                own = [t for t, l in zip(texts, langs) if l == lang]
                for at in range(0, len(own), 200):
                    codes, counts = _counts(" ".join(own[at : at + 200]))
                    yield pa.RecordBatch.from_arrays([pa.array([lang] * len(codes)), pa.array(codes), pa.array(counts)], ["lang", "gram", "n"])

    grams = known.mapInArrow(tidy(count), "lang string, gram long, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n"))
    by_count = Window.partitionBy("lang").orderBy(F.desc("n"), "gram")
    top = grams.withColumn("place", F.row_number().over(by_count)).where(F.col("place") <= places)
    profiles: dict[str, list[int]] = {lang: [] for lang in sorted(langs)}
    for row in sorted(top.collect(), key=lambda r: (r["lang"], r["place"])):
        profiles[row["lang"]].append(row["gram"])
    return profiles


class Classifier:
    """Out-of-place distances of texts to all profiles at once."""

    def __init__(self, profiles: dict[str, list[int]], places: int = PLACES):
        self.langs, self.places = sorted(profiles), places
        self.codes = np.unique(np.concatenate([np.array(profiles[x], np.int64) for x in self.langs] or [np.empty(0, np.int64)]))
        self.place = np.full((len(self.codes), len(self.langs)), -1, np.int64)
        for at, lang in enumerate(self.langs):
            self.place[np.searchsorted(self.codes, profiles[lang]), at] = np.arange(len(profiles[lang]))

    def predict(self, text: str | None) -> tuple[str, float]:
        """Language and likeness: 1 - distance / the distance of a text that shares no n-gram."""
        if not text:
            return UNDETERMINED, 0.0
        codes, counts = _counts(text)
        own = _ranked(codes, counts, self.places)
        if not len(own) or not self.langs or not (codes < 1 << 21).any():
            return UNDETERMINED, 0.0
        at = np.minimum(np.searchsorted(self.codes, own), len(self.codes) - 1)
        there = self.place[at]
        there[self.codes[at] != own] = -1
        away = np.abs(there - np.arange(len(own))[:, None])
        away = np.where(there < 0, self.places, np.minimum(away, self.places)).sum(0)
        best = int(np.argmin(away))
        return self.langs[best], float(1.0 - away[best] / (self.places * len(own)))


def predict(docs: DataFrame, profiles: dict[str, list[int]], keep: list[str], places: int = PLACES, names: tuple[str, str] = ("lang_pred", "score")) -> DataFrame:
    """`keep` columns of every document with `lang_pred` and `score` (or `names`) of its whole text.

    A null text, or one without a letter, is `und` with score 0, and so is every text if there
    are no profiles. Ties go to the first language by name. Only the text is an input of the
    prediction; one-letter n-grams show whether it has a letter.
    """
    wanted = docs.select(*[F.col(f"`{c}`") for c in keep], F.col("text").alias("__text"))
    fields = ", ".join(f"`{c}` {t}" for c, t in wanted.select(*[f"`{c}`" for c in keep]).dtypes)

    def run(batches):
        model = Classifier(profiles, places)
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                found = [model.predict(t) for t in part.column(part.num_columns - 1).to_pylist()]
                columns = part.columns[:-1] + [pa.array([x[0] for x in found], pa.string()), pa.array([x[1] for x in found], pa.float64())]
                yield pa.RecordBatch.from_arrays(columns, [*keep, *names])

    return wanted.mapInArrow(tidy(run), f"{fields}, {names[0]} string, {names[1]} double")


def identify(docs: DataFrame) -> DataFrame:
    """doc_id, held_out, lang_pred and score of every document."""
    found = predict(docs.select("doc_id", "text"), fit(docs), ["doc_id"])
    return found.select("doc_id", held_out().alias("held_out"), "lang_pred", "score")


def limits(docs: DataFrame, profiles: dict[str, list[int]], reject_below: float = REJECT_BELOW, places: int = PLACES) -> list[float]:
    """The least score of a text in one of the languages, by its class of length.

    It comes from all labelled documents that are not held out, whole and cut to their first
    words: MARGIN times as far below the lowest hundredth of their scores as that is below the
    middle. A class with fewer than ENOUGH scores has the lowest limit of the others.
    """

    def score(batches):
        model = Classifier(profiles, places)
        for batch in batches:
            found = []
            for text in batch.column(1).to_pylist():
                words = text.split(None, CUTS[-1])
                parts = [text, *(" ".join(words[:n]) for n in CUTS if n < len(words))]
                found += [(len(t), x[1]) for t, x in zip(parts, map(model.predict, parts)) if x[0] != UNDETERMINED]
            classes = np.searchsorted(LENGTHS, [x[0] for x in found], "right") - 1
            yield pa.RecordBatch.from_arrays([pa.array(classes, pa.int32()), pa.array([x[1] for x in found], pa.float64())], ["length", "score"])

    scores = _known(docs).mapInArrow(tidy(score), "length int, score double")
    rows = scores.groupBy("length").agg(F.count("*").alias("n"), F.percentile_approx("score", [0.01, 0.5], 10_000).alias("q")).collect()
    fitted = {r["length"]: max(reject_below, r["q"][0] - MARGIN * (r["q"][1] - r["q"][0])) for r in rows if r["n"] >= ENOUGH}
    return [fitted.get(c, min(fitted.values(), default=reject_below)) for c in range(len(LENGTHS))]


def accept(docs: DataFrame, reject_below: float = REJECT_BELOW) -> DataFrame:
    """The documents written in one of the learned languages, with their own columns.

    Rejected: null texts, texts without a letter, and texts less like every profile than the
    labelled documents of about the same length are like theirs (see `limits`). Columns may have
    any names; an empty table gives no rows.
    """
    columns, profiles = docs.columns, fit(docs)
    least = F.lit(reject_below)
    for low, limit in zip(LENGTHS, limits(docs, profiles, reject_below)):
        least = F.when(F.length("text") >= low, F.lit(limit)).otherwise(least)
    found = predict(docs, profiles, columns, names=("__lang_pred", "__score"))
    return found.where((F.col("__lang_pred") != UNDETERMINED) & (F.col("__score") >= least)).select(*[f"`{c}`" for c in columns])
