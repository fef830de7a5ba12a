"""Language identification by rank-order profiles of character n-grams.

A profile lists the most frequent 1- to 3-grams of lower-cased letters, with runs of
anything else standing as one blank at word ends. A text's own profile is compared with
each language's: an n-gram adds the difference of its two ranks, one that the language
lacks adds the profile length. The language with the smallest sum wins, ties go to the
first by code point.

Counting for training covers every training document; only the top of each language's
list, bounded by ``size`` and ``MAX_LANGUAGES``, reaches the driver.

Defined cases: null texts and texts without a letter are ``und`` with score 0, no others; so is
everything if there is nothing to learn from; a text of letters that no profile knows is
equally far from all, so the tie rule names the first language, with score 0; a null id takes part in training as an empty
id; languages are compared as given, null languages teach nothing.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tightgraph.llm.batches import bounded_batches, runs

UNKNOWN = "und"
PROFILE_SIZE = 300
MAX_LANGUAGES = 2000
_BLANK = 32
#: N-gram keys take some hundred bytes for each byte of text, so runs are short.
_RUN = 1 << 18
_SPREAD = 16


@lru_cache(maxsize=1)
def _letters() -> np.ndarray:
    return np.fromiter((chr(c).isalpha() for c in range(0x110000)), bool, 0x110000)


def _clean(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Code points of all texts in a row, letters and single blanks, and the text of each; every text starts and ends blank."""
    parts = [np.frombuffer(f" {t.lower()} ".encode("utf-32-le", "surrogatepass"), np.uint32) for t in texts]
    flat = np.concatenate(parts).astype(np.int64)
    owner = np.repeat(np.arange(len(texts)), [len(p) for p in parts])
    letter = _letters()[flat]
    keep = letter.copy()
    keep[1:] |= letter[:-1] | (owner[1:] != owner[:-1])
    keep[0] = True
    return np.where(letter, flat, _BLANK)[keep], owner[keep]


def _gram_counts(texts: list[str], group: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """``(group, gram, count)`` sorted by group and gram; a gram packs up to three code points of 21 bits."""
    flat, owner = _clean(texts)
    own = group[owner]
    alphabet = np.unique(flat)
    base = len(alphabet) + 1
    if int(own.max() + 1) * base**3 >= 1 << 63:
        if len(texts) == 1:
            raise OverflowError("more letters than an n-gram can number")
        half = len(texts) // 2
        both = [np.concatenate(x) for x in zip(_gram_counts(texts[:half], group[:half]), _gram_counts(texts[half:], group[half:]))]
        order = np.lexsort((both[1], both[0]))
        g, k, n = (x[order] for x in both)
        head = np.flatnonzero(np.concatenate(([True], (g[1:] != g[:-1]) | (k[1:] != k[:-1]))))
        return g[head], k[head], np.add.reduceat(n, head)
    digit = np.searchsorted(alphabet, flat) + 1 if len(alphabet) > 4096 else _dense(alphabet)[flat]
    blank = flat == _BLANK
    lead = own * base**3 + digit * base**2
    one = lead[~blank]
    two = (lead[:-1] + digit[1:] * base)[~(blank[:-1] & blank[1:])]
    three = (lead[:-2] + digit[1:-1] * base + digit[2:])[~blank[1:-1]]
    keys = np.sort(np.concatenate([one, two, three]))
    if not len(keys):
        return (np.zeros(0, np.int64),) * 3
    head = np.flatnonzero(np.concatenate(([True], keys[1:] != keys[:-1])))
    count = np.diff(np.append(head, len(keys)))
    key = keys[head]
    points = np.concatenate(([0], alphabet))
    gram = points[key // base**2 % base] << 42 | points[key // base % base] << 21 | points[key % base]
    return key // base**3, gram, count


def _dense(alphabet: np.ndarray) -> np.ndarray:
    table = np.zeros(int(alphabet[-1]) + 1, np.int64)
    table[alphabet] = np.arange(1, len(alphabet) + 1)
    return table


def _ranked(group: np.ndarray, gram: np.ndarray, count: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The ``size`` most frequent grams of each group with their rank from 0; ties by gram."""
    order = np.argsort((group << 32) - count, kind="stable")
    group, gram = group[order], gram[order]
    head = np.flatnonzero(np.concatenate(([True], group[1:] != group[:-1])))
    rank = np.arange(len(group)) - np.repeat(head, np.diff(np.append(head, len(group))))
    top = rank < size
    return group[top], gram[top], rank[top]


def _count_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for part in runs(batch, "text", _RUN):
            names, group = np.unique(np.array(part.column("lang").to_pylist(), dtype=object).astype(str), return_inverse=True)
            own, gram, count = _gram_counts(part.column("text").to_pylist(), group)
            yield pa.RecordBatch.from_arrays([pa.array(names[own].tolist(), pa.string()), pa.array(gram), pa.array(count.astype(np.int64))], ["lang", "gram", "n"])


@dataclass
class Profiles:
    """Ranks of the known n-grams: one row for each language, ``size`` where it lacks the n-gram."""

    languages: list[str]
    grams: np.ndarray
    ranks: np.ndarray
    size: int


def fit(docs: DataFrame, text_col: str = "text", lang_col: str = "lang", size: int = PROFILE_SIZE) -> Profiles:
    """Count over all rows with a language and take the top of each language's n-grams."""
    rows = docs.select(F.col(text_col).cast("string").alias("text"), F.col(lang_col).cast("string").alias("lang")).where("text IS NOT NULL AND lang IS NOT NULL")
    counts = rows.mapInArrow(_count_batches, "lang string, gram long, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n"))
    best = lambda *keys: F.row_number().over(Window.partitionBy(*keys).orderBy(F.desc("n"), "gram"))
    spread = counts.withColumn("salt", F.pmod(F.xxhash64("gram"), F.lit(_SPREAD)))
    near = spread.withColumn("r", best("lang", "salt")).where(F.col("r") <= size)
    top = near.withColumn("r", best("lang")).where(F.col("r") <= size).select("lang", "gram", "r").limit(MAX_LANGUAGES * size + 1).collect()
    if len(top) > MAX_LANGUAGES * size:
        raise ValueError(f"more than {MAX_LANGUAGES} languages")
    languages = sorted({r["lang"] for r in top}, key=str.encode)
    grams = np.unique(np.array([r["gram"] for r in top], np.int64))
    ranks = np.full((len(languages), len(grams)), size, np.int64)
    place = {name: k for k, name in enumerate(languages)}
    for r in top:
        ranks[place[r["lang"]], np.searchsorted(grams, r["gram"])] = r["r"] - 1
    return Profiles(languages, grams, ranks, size)


def distances(texts: list[str], profiles: Profiles) -> tuple[np.ndarray, np.ndarray]:
    """Out-of-place distance of each text to each language over its largest possible value, 1 without letters; and whether it has letters."""
    out, lettered = np.ones((len(texts), max(len(profiles.languages), 1))), np.zeros(len(texts), bool)
    group, gram, rank = _ranked(*_gram_counts(texts, np.arange(len(texts))), profiles.size)
    lettered[group] = True
    if not len(group) or not len(profiles.grams):
        return out, lettered
    at = np.minimum(np.searchsorted(profiles.grams, gram), len(profiles.grams) - 1)
    known = profiles.grams[at] == gram
    head = np.flatnonzero(np.concatenate(([True], group[1:] != group[:-1])))
    own, n = group[head], np.diff(np.append(head, len(group)))
    for k, ranks in enumerate(profiles.ranks):
        theirs = np.where(known, ranks[at], profiles.size)
        places = np.where(theirs == profiles.size, profiles.size, np.abs(theirs - rank))
        out[own, k] = np.add.reduceat(places, head) / (n * profiles.size)
    return out, lettered


def _predict_batches(profiles: Profiles):
    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keys = [n for n in batch.schema.names if n != "text"]
            for part in runs(batch, "text", _RUN):
                texts = [t or "" for t in part.column("text").to_pylist()]
                far, lettered = distances(texts, profiles)
                best = far.argmin(axis=1)
                lowest = far[np.arange(len(texts)), best]
                lang = [profiles.languages[b] if known and profiles.languages else UNKNOWN for b, known in zip(best, lettered)]
                yield pa.RecordBatch.from_arrays([*[part.column(k) for k in keys], pa.array(lang, pa.string()), pa.array(1 - lowest)], [*keys, "lang_pred", "score"])

    return work


def predict(docs: DataFrame, profiles: Profiles, text_col: str = "text", keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """The columns ``keep`` with ``lang_pred`` and ``score``, the share of the largest distance that is left."""
    rows = docs.select(*[F.col(k).alias(f"k{i}") for i, k in enumerate(keep)], F.col(text_col).cast("string").alias("text"))
    kinds = ", ".join(f"k{i} {docs.schema[k].dataType.simpleString()}" for i, k in enumerate(keep))
    found = rows.mapInArrow(_predict_batches(profiles), f"{kinds}, lang_pred string, score double")
    return found.select(*[F.col(f"k{i}").alias(k) for i, k in enumerate(keep)], "lang_pred", "score")


def held_out(doc_id: Column) -> Column:
    """The third of the documents that is kept from training."""
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit(""))) % 3 == 1


def accept(docs: DataFrame, text_col: str = "text", lang_col: str = "lang", min_score: float = 0.15, size: int = PROFILE_SIZE) -> DataFrame:
    """The rows of ``docs`` whose text looks like one of the languages in it: not ``und``, score at least ``min_score``.

    A text in letters that no profile knows has score 0 and goes: the corpus has no language
    that it could be. Nothing is evaluated here, so the profiles count all rows that have a language.
    """
    bounded_batches(docs.sparkSession)
    profiles = fit(docs, text_col, lang_col, size)
    return _filtered(docs, profiles, text_col, min_score)


def _filtered(docs: DataFrame, profiles: Profiles, text_col: str, min_score: float) -> DataFrame:
    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in runs(batch, text_col, _RUN):
                texts = [t or "" for t in part.column(text_col).to_pylist()]
                far, lettered = distances(texts, profiles)
                yield part.filter(pa.array(lettered & (1 - far.min(axis=1) >= min_score) & bool(profiles.languages)))

    return docs.mapInArrow(work, docs.schema)
