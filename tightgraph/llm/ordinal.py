"""Quality classifier for graded ratings: cumulative-link regression on hashed text.

One weight vector over hashed words is shared by all grades; ordered thresholds cut its
score into grades, P(grade >= k) = logistic(score - threshold_k). A text is scored by the
expected grade and by the tail probability of reaching a chosen grade. Features are the
square roots of word counts in ``2**BITS`` hash bins, scaled to unit length, so long texts
do not weigh more; words count without case and edge punctuation.

Weights are fitted on the driver from the documents of at most ``MAX_TRAIN_DOCS`` labelled ids, taken
in the order of a hash of the id; of an id that repeats, the lowest grade and the text that
hashes lowest count. Everything else reads all rows.

Defined cases: null and empty texts have no features and get the grades' base rates; rows
without a grade teach nothing; with no graded row at all every result is null; grades may be
any integers, and one grade alone has probability 1.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tightgraph.llm.batches import runs, utf8
from tightgraph.llm.sampling import sampled_keys

BITS = 16
MAX_TRAIN_DOCS = 5_000
_EDGES = b".,;:!?\"'()[]{}<>|"


def hashed_words(raw: bytes, bits: int = BITS) -> tuple[np.ndarray, np.ndarray]:
    """Bins and weights of one text; the weights' squares add up to one."""
    mask = (1 << bits) - 1
    tally: Counter[int] = Counter()
    for word, n in Counter(raw.lower().split()).items():
        core = word.strip(_EDGES)
        tally[xxhash.xxh64_intdigest(core or word) & mask] += n
        if core != word:
            tally[xxhash.xxh64_intdigest(word[len(word.rstrip(_EDGES)) :], 1) & mask] += n
    bins = np.fromiter(tally.keys(), np.int64, len(tally))
    weight = np.sqrt(np.fromiter(tally.values(), np.float64, len(tally)))
    order = np.argsort(bins)
    total = np.sqrt((weight**2).sum())
    return bins[order], weight[order] / total if total else weight


@dataclass
class OrdinalModel:
    """Shared weights, ordered thresholds between neighbouring grades, and the grades."""

    weights: np.ndarray
    thresholds: np.ndarray
    grades: list[int]
    bits: int

    def tails(self, score: np.ndarray) -> np.ndarray:
        """P(grade >= each grade but the lowest), one row for each score."""
        return 1 / (1 + np.exp(np.clip(self.thresholds[None, :] - score[:, None], -500, 500)))

    def expected(self, score: np.ndarray) -> np.ndarray:
        steps = np.diff(np.array(self.grades, float))
        return self.grades[0] + self.tails(score) @ steps


def _feature_batches(bits: int):
    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in runs(batch, "text"):
                both = [hashed_words(raw, bits) for raw in utf8(part, "text")]
                yield pa.RecordBatch.from_arrays(
                    [part.column("grade"), pa.array([b.astype(np.int32) for b, _ in both], pa.list_(pa.int32())), pa.array([w.astype(np.float32) for _, w in both], pa.list_(pa.float32()))],
                    ["grade", "bins", "weight"],
                )

    return work


def fit_arrays(grade: np.ndarray, rows: list[tuple[np.ndarray, np.ndarray]], bits: int = BITS, l2: float = 1e-4, steps: int = 150) -> OrdinalModel | None:
    """Maximum penalised likelihood by Adam on all rows at once."""
    grades = sorted({int(g) for g in grade})
    if not grades:
        return None
    rank = np.searchsorted(grades, grade)
    share = np.array([(rank >= k).mean() for k in range(1, len(grades))])
    middle = np.clip(share, 1e-6, 1 - 1e-6)
    base = np.log((1 - middle) / middle)
    weights = np.zeros(1 << bits)
    if len(grades) == 1:
        return OrdinalModel(weights, np.zeros(0), grades, bits)
    bins = np.concatenate([b for b, _ in rows]) if rows else np.zeros(0, np.int64)
    value = np.concatenate([w for _, w in rows]) if rows else np.zeros(0)
    owner = np.repeat(np.arange(len(rows)), [len(b) for b, _ in rows])
    used, place = np.unique(bins, return_inverse=True)
    w, first, gaps = np.zeros(len(used)), base[0], np.log(np.maximum(np.diff(base), 1e-3))
    state = [np.concatenate([w, [first], gaps]), 0, 0]
    n = len(rows)
    for step in range(1, steps + 1):
        x, m1, m2 = state
        w, cuts = x[: len(used)], np.cumsum(np.concatenate([x[len(used) : len(used) + 1], np.exp(x[len(used) + 1 :])]))
        score = np.bincount(owner, value * w[place], n)
        tail = 1 / (1 + np.exp(np.clip(cuts[None, :] - score[:, None], -60, 60)))
        wide = np.concatenate([np.ones((n, 1)), tail, np.zeros((n, 1))], axis=1)
        slope = wide * (1 - wide)
        at = np.arange(n)
        p = np.maximum(wide[at, rank] - wide[at, rank + 1], 1e-12)
        up, down = slope[at, rank] / p, slope[at, rank + 1] / p
        by_score = up - down
        by_cut = np.zeros((n, len(grades) + 1))
        by_cut[at, rank] -= up
        by_cut[at, rank + 1] += down
        cut_sum = by_cut[:, 1:-1].mean(axis=0)
        later = np.cumsum(cut_sum[::-1])[::-1]
        g = -np.concatenate([np.bincount(place, value * by_score[owner], len(used)) / n, later[:1], later[1:] * np.exp(x[len(used) + 1 :])])
        g[: len(used)] += l2 * w
        m1, m2 = 0.9 * m1 + 0.1 * g, 0.999 * m2 + 0.001 * g * g
        state = [x - 0.1 * (m1 / (1 - 0.9**step)) / (np.sqrt(m2 / (1 - 0.999**step)) + 1e-8), m1, m2]
    x = state[0]
    weights[used] = x[: len(used)]
    return OrdinalModel(weights, np.cumsum(np.concatenate([x[len(used) : len(used) + 1], np.exp(x[len(used) + 1 :])])), grades, bits)


def fit(docs: DataFrame, grades: DataFrame, text_col: str = "text", grade_col: str = "grade", id_col: str = "doc_id", max_docs: int = MAX_TRAIN_DOCS, bits: int = BITS) -> OrdinalModel | None:
    """Fit on at most ``max_docs`` ids of ``grades`` and the texts of their documents.

    The sample is taken from the narrow grades, so its size bounds what is broadcast to the
    documents; only the sampled texts move, one for each id.
    """
    rated = grades.select(F.col(id_col).alias("id"), F.col(grade_col).cast("int").alias("grade")).where("id IS NOT NULL AND grade IS NOT NULL")
    keys = sampled_keys(rated, F.col("id"), max_docs)
    taken = rated.join(F.broadcast(keys.select(F.col("key").alias("id"), "turn")), "id").groupBy("id", "turn").agg(F.min("grade").alias("grade"))
    texts = docs.select(F.col(id_col).alias("id"), F.col(text_col).cast("string").alias("text"))
    one = texts.join(F.broadcast(taken), "id").groupBy("id", "turn", "grade").agg(F.min_by("text", F.xxhash64("text")).alias("text"))
    rows = one.orderBy("turn", "id").select("grade", "text").mapInArrow(_feature_batches(bits), "grade int, bins array<int>, weight array<float>")
    got = rows.toPandas()
    return fit_arrays(got["grade"].to_numpy(), [(np.asarray(b, np.int64), np.asarray(w, np.float64)) for b, w in zip(got["bins"], got["weight"])], bits)


def _score_batches(model: OrdinalModel | None, at_least: int, keep: int):
    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in runs(batch, "text"):
                names = [*part.schema.names[:keep], "expected_grade", "tail_probability"]
                if model is None:
                    none = pa.nulls(part.num_rows, pa.float64())
                    yield pa.RecordBatch.from_arrays([*[part.column(k) for k in range(keep)], none, none], names)
                    continue
                both = [hashed_words(raw, model.bits) for raw in utf8(part, "text")]
                score = np.array([float(model.weights[b] @ w) for b, w in both])
                step = sum(g < at_least for g in model.grades)
                tails = model.tails(score)
                tail = np.ones(len(score)) if step == 0 else np.zeros(len(score)) if step > tails.shape[1] else tails[:, step - 1]
                yield pa.RecordBatch.from_arrays([*[part.column(k) for k in range(keep)], pa.array(model.expected(score)), pa.array(tail)], names)

    return work


def score(docs: DataFrame, model: OrdinalModel | None, at_least: int, text_col: str = "text", keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """The columns ``keep`` with ``expected_grade`` and ``tail_probability`` = P(grade >= ``at_least``)."""
    rows = docs.select(*[F.col(k).alias(f"k{i}") for i, k in enumerate(keep)], F.col(text_col).cast("string").alias("text"))
    kinds = "".join(f"k{i} {docs.schema[k].dataType.simpleString()}, " for i, k in enumerate(keep))
    found = rows.mapInArrow(_score_batches(model, at_least, len(keep)), f"{kinds}expected_grade double, tail_probability double")
    return found.select(*[F.col(f"k{i}").alias(k) for i, k in enumerate(keep)], "expected_grade", "tail_probability")
