"""Quality rules by distribution divergence, in DataFrame functions only.

Each text gives two histograms: how its non-space characters fall into classes, and how
its words fall on the common words of its language (one bin each, one for all others). The
reference of a language is the sum of these histograms over all its documents. A document
is dropped when the Jensen-Shannon distance (base 2, so 0 to 1) of a histogram to its
language's reference is above a bound, provided the text is long enough for the histogram
to mean anything; short texts pass that rule. Base rules on length and repetition come
first.

Defined cases: a null text has no words; an unknown or null language is compared with the
character reference of all documents and skips the word rule; empty tables give no rows;
repeated rows give repeated results; columns that are not named are not read.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tightgraph.session import cut_lineage

#: Very frequent function words of each language.
COMMON_WORDS: dict[str, tuple[str, ...]] = {
    "en": ("the", "of", "and", "to", "in", "is", "that", "for", "it", "was", "on", "are", "with", "be"),
    "fr": ("de", "la", "le", "et", "les", "des", "en", "un", "une", "du", "que", "est", "dans", "qui"),
    "de": ("der", "die", "und", "in", "den", "von", "zu", "das", "mit", "sich", "des", "auf", "ist", "nicht"),
    "es": ("de", "la", "que", "el", "en", "y", "los", "se", "del", "las", "un", "por", "con", "no"),
}
SPACE = "[\\x20\\x09-\\x0D]+"
#: Character classes in the order they are taken away from a text; what is left is the last class.
CLASSES: tuple[tuple[str, str], ...] = (
    ("lower", "[a-z]+"),
    ("upper", "[A-Z]+"),
    ("digit", "[0-9]+"),
    ("stop", "[.,;:?'\"()-]+"),
    ("symbol", "[\\x21-\\x7E]+"),
)


@dataclass(frozen=True)
class DivergenceRules:
    """Bounds of the rules. Distances are square roots of base-2 divergences."""

    min_words: int = 50
    max_repeat_percent: int = 50
    max_char_distance: float = 0.25
    max_word_distance: float = 0.27
    min_chars_for_distance: int = 200
    min_words_for_distance: int = 120
    common_words: dict[str, tuple[str, ...]] = field(default_factory=lambda: COMMON_WORDS)


def words_of(text: Column) -> Column:
    """The text's words: runs of anything but space and the ASCII controls 9 to 13."""
    return F.filter(F.split(text, SPACE), lambda w: w != "")


def _placed(windows: Column) -> Column:
    """Windows with their positions, sorted by hash; null if none repeats."""
    placed = F.sort_array(F.transform(windows, lambda h, i: F.struct(h.alias("h"), i.alias("i"))))
    return F.when(F.size(F.array_distinct(windows)) < F.size(windows), placed)


def _repeated(placed: Column) -> Column:
    """Positions in order of the windows that are equal to a neighbour in the sorted list."""
    flagged = F.zip_with(
        F.zip_with(placed, F.slice(placed, 2, F.size(placed)), lambda a, b: F.struct(a.alias("a"), b.alias("b"))),
        F.concat(F.array(F.lit(None).cast("struct<h:bigint,i:int>")), placed),
        lambda pair, before: F.when((pair["a"]["h"] == pair["b"]["h"]) | (pair["a"]["h"] == before["h"]), pair["a"]["i"]),
    )
    return F.sort_array(F.filter(flagged, lambda i: i.isNotNull()))


def _covered(order: Column) -> Column:
    """Words in those windows: each counts up to the next such window, or three."""
    steps = F.zip_with(order, F.slice(order, 2, F.size(order)), lambda a, b: F.when(b.isNull(), 3).otherwise(F.least(b - a, F.lit(3))))
    return F.coalesce(F.aggregate(steps, F.lit(0), lambda acc, x: acc + x), F.lit(0)).cast("long")


def features(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", rules: DivergenceRules = DivergenceRules()) -> DataFrame:
    """Counts and both histograms of each row; one narrow pass, no shuffle."""
    base = docs.select(F.col(id_col).alias("doc_id"), F.col(lang_col).alias("lang"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"))
    split = base.select("doc_id", "lang", "text", words_of(F.col("text")).alias("words"), F.regexp_replace("text", SPACE, "").alias("rest"))
    out = split.select(
        "doc_id",
        "lang",
        "words",
        F.size("words").cast("long").alias("n_words"),
        F.length("rest").cast("long").alias("word_chars"),
        F.filter(F.split("text", "\n"), lambda line: line.rlike("[^\\x20\\x09-\\x0D]")).alias("lines"),
        F.transform(
            F.slice("words", 3, F.size("words")),
            lambda w, i: F.xxhash64(F.element_at("words", i + 1), F.element_at("words", i + 2), w),
        ).alias("windows"),
        "rest",
        F.length(F.regexp_replace("rest", "[#*$%&|<>]+", "")).alias("plain"),
    )
    table = F.create_map(*[x for k, v in rules.common_words.items() for x in (F.lit(k), F.array(*map(F.lit, v)))])
    known = sorted({w for v in rules.common_words.values() for w in v})
    out = out.select(
        "doc_id",
        "lang",
        "n_words",
        "word_chars",
        (F.col("word_chars") - F.col("plain")).cast("long").alias("n_symbols"),
        (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long").alias("n_dup_lines"),
        _placed(F.col("windows")).alias("placed"),
        F.filter("words", lambda w: w.isin(known)).alias("common"),
        F.element_at(table, F.col("lang")).alias("list"),
        "rest",
    )
    left, sizes = F.col("rest"), []
    for _, pattern in CLASSES:
        fewer = F.regexp_replace(left, pattern, "")
        sizes.append((F.length(left) - F.length(fewer)).cast("double"))
        left = fewer
    hits = F.transform("list", lambda k: F.size(F.filter("common", lambda c: c == k)).cast("double"))
    # Each step of the repeat count stands in a projection of its own, so that no step is evaluated twice.
    return out.select(
        *[c for c in out.columns if c not in ("rest", "common", "list", "placed")],
        _repeated(F.col("placed")).alias("order"),
        F.array(*sizes, F.length(left).cast("double")).alias("char_hist"),
        hits.alias("hits"),
    ).select(
        "*",
        _covered(F.col("order")).alias("n_repeat_words"),
        F.concat("hits", F.array(F.col("n_words").cast("double") - F.aggregate("hits", F.lit(0.0), lambda a, x: a + x))).alias("word_hist"),
    ).drop("hits", "order")


def jensen_shannon(p: Column, q: Column) -> Column:
    """Distance of two count arrays of equal length; null if either is empty of counts."""
    total = lambda h: F.aggregate(h, F.lit(0.0), lambda a, x: a + x)
    part = lambda x, y: F.when(x > 0, x * F.log2(2 * x / (x + y))).otherwise(0.0)
    pairs = F.zip_with(p, q, lambda a, b: F.struct((a / total(p)).alias("a"), (b / total(q)).alias("b")))
    twice = F.aggregate(pairs, F.lit(0.0), lambda acc, s: acc + part(s["a"], s["b"]) + part(s["b"], s["a"]))
    return F.when((total(p) > 0) & (total(q) > 0), F.sqrt(F.greatest(twice / 2, F.lit(0.0))))


def _summed(column: str, bins: int) -> list[Column]:
    return [F.sum(F.get(F.col(column), k)).alias(f"{column}_{k}") for k in range(bins)]


def references(feats: DataFrame, rules: DivergenceRules) -> DataFrame:
    """``ref_lang, ref_chars, ref_words`` for the listed languages, and a null row for all documents together."""
    chars, words = len(CLASSES) + 1, max(map(len, rules.common_words.values())) + 1
    listed = F.when(F.col("lang").isin(list(rules.common_words)), F.col("lang"))
    sums = feats.groupBy(listed.alias("ref_lang")).agg(*_summed("char_hist", chars), *_summed("word_hist", words))
    fold = lambda name, bins: F.array_compact(F.array(*[F.col(f"{name}_{k}") for k in range(bins)]))
    rows = sums.select("ref_lang", fold("char_hist", chars).alias("ref_chars"), fold("word_hist", words).alias("ref_words"))
    add = [F.sum(F.get("ref_chars", k)) for k in range(chars)]
    everything = rows.agg(F.array(*add).alias("ref_chars")).select(
        F.lit(None).cast("string").alias("ref_lang"), "ref_chars", F.lit(None).cast("array<double>").alias("ref_words")
    )
    return rows.where("ref_lang IS NOT NULL").unionByName(everything)


def judge(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", rules: DivergenceRules = DivergenceRules()) -> DataFrame:
    """Counts, distances and verdicts of each row.

    The features are written once to the shared folder; the references are as many rows as
    languages are listed, so they are broadcast by construction.
    """
    feats = cut_lineage(features(docs, id_col, text_col, lang_col, rules))
    refs = references(feats, rules)
    listed = F.when(F.col("lang").isin(list(rules.common_words)), F.col("lang"))
    joined = feats.withColumn("own", listed).join(F.broadcast(refs), F.col("own").eqNullSafe(F.col("ref_lang")), "left")
    measured = joined.select(
        *[c for c in feats.columns if c not in ("char_hist", "word_hist")],
        jensen_shannon(F.col("char_hist"), F.col("ref_chars")).alias("char_distance"),
        jensen_shannon(F.col("word_hist"), F.col("ref_words")).alias("word_distance"),
    )
    far_chars = (F.col("word_chars") >= rules.min_chars_for_distance) & (F.col("char_distance") > rules.max_char_distance)
    far_words = (F.col("n_words") >= rules.min_words_for_distance) & (F.col("word_distance") > rules.max_word_distance)
    failed = (F.col("n_words") < rules.min_words) | (100 * F.col("n_repeat_words") > rules.max_repeat_percent * F.col("n_words"))
    return measured.select(
        "*",
        failed.alias("base_failed"),
        (~failed & ~reduce(lambda a, b: a | b, (F.coalesce(x, F.lit(False)) for x in (far_chars, far_words)))).alias("kept"),
    )
