"""Personal data by exact patterns and a skip-chain conditional random field.

Base spans come from four patterns and are never changed. The field adds spans. Its nodes
are the tokens that hold a digit or an ``@``; every other token is plain text. Neighbouring
nodes share a transition potential; distant nodes of a document that repeat or resemble one
another share an agreement potential: tokens with the same e-mail name, and numbers, in one
token or in a row of adjacent ones (``MIN_KEY_DIGITS`` digits or more), that end in the same
digits. Each is linked to the next such token and to the first one, so links stay linear in
the tokens and evidence of the first mention reaches every later one in a step. Labels of
tokens inside base spans are known and pass their evidence on. Loopy sum-product message
passing runs over all documents of a run at once until no message changes by more than
``SETTLED`` (at most ``ROUNDS`` rounds, which damped messages do not need on such links) and
gives each token a marginal; tokens whose label is likelier than ``min_probability`` become
spans, joined with their neighbours of the same label.

Weights are fitted by pseudo-likelihood on tokens of a bounded sample of documents that hold
base spans, which serve as labels (``SAMPLE_DOCS``, ``SAMPLE_TOKENS``). Every token is seen twice,
once without the features by which the patterns themselves tell a kind, as the mentions that
the patterns miss look. How much alike tokens agree is learned by
the label of the other alone: beside all other evidence, which told the label in the first place, it would
seem to say nothing.

Defined cases: null texts are empty and have no spans; documents without a node are not
modelled; with nothing to learn from only base spans are found; repeated rows repeat.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tightgraph.llm.batches import bounded_batches, runs
from tightgraph.llm.sampling import sampled_keys

KINDS = ("email", "ip", "card", "phone")
LABELS = ("plain", *KINDS)
SAMPLE_DOCS = 4000
SAMPLE_TOKENS = 60_000
MIN_PROBABILITY = 0.9
#: Digits of a number that may name it; shorter numbers are alike by chance.
MIN_KEY_DIGITS = 7
ROUNDS = 200
SETTLED = 1e-4
Span = tuple[int, int]

_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_IP = re.compile(r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}")
_CARD = re.compile(r"[0-9](?:[ -]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][ ().0-9-]+[0-9]")
_NODE = re.compile(r"[0-9@]")
_WORD = re.compile(r"\S+")
_TRIM = ".,;:!?\"'()[]{}<>|$%&#*="


def luhn(digits: str) -> bool:
    """Check digit rule of payment cards."""
    total = 0
    for k, d in enumerate(reversed(digits)):
        n = ord(d) - 48
        total += n if k % 2 == 0 else (2 * n - 9 if n > 4 else 2 * n)
    return total % 10 == 0


def _emails(text: str) -> list[Span]:
    """Leftmost non-overlapping matches, found from each ``@`` outward in linear time."""
    out, free, at = [], 0, text.find("@")
    while at >= 0:
        start = at
        while start > free and text[start - 1] in _LOCAL:
            start -= 1
        found = _DOMAIN.match(text, at + 1) if start < at else None
        if found:
            out.append((start, found.end()))
            free = found.end()
        else:
            free = at + 1
        at = text.find("@", free)
    return out


def _digits(text: str) -> str:
    return "".join(c for c in text if "0" <= c <= "9")


def base_spans(text: str) -> dict[str, list[Span]]:
    """Spans of the four patterns, leftmost and non-overlapping for each kind; failing matches are dropped."""
    out: dict[str, list[Span]] = {k: [] for k in KINDS}
    if "@" in text:
        out["email"] = _emails(text)
    if "." in text:
        out["ip"] = [m.span() for m in _IP.finditer(text) if all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or "0") <= 255 for p in m[0].split("."))]
    for m in _CARD.finditer(text):
        if m.end() - m.start() >= 13 and 13 <= len(d := _digits(m[0])) <= 19 and luhn(d):
            out["card"].append(m.span())
    if "+" in text:
        out["phone"] = [m.span() for m in _PHONE.finditer(text) if 9 <= len(_digits(m[0])) <= 15]
    return out


@dataclass
class Nodes:
    """Tokens of one or more documents that take part in the field."""

    doc: list[int]
    start: list[int]
    end: list[int]
    word: list[int]
    label: list[int]  # known label by base spans, else -1
    features: list[list[int]]
    whole: list[int]  # label that the token has all by itself, else 0
    key: list[str]


_FEATURES = (
    "bias at email_shape ip_shape luhn plus short_number mid_number phone_number card_number long_number has_letter only_digits dotted dashed brackets "
    "hexlike beside_before beside_after first_upper slash equals"
).split()
_F = {name: k for k, name in enumerate(_FEATURES)}
#: Features that the patterns themselves go by.
_TELLING = [_F[x] for x in ("email_shape", "ip_shape", "luhn", "plus", "at", "phone_number", "card_number", "dotted", "dashed", "brackets")]


def _describe(core: str, token: str, before: bool, after: bool) -> tuple[list[int], int, str]:
    digits = _digits(core)
    n = len(digits)
    names = ["bias"]
    whole, key = 0, ""
    letters = any(c.isalpha() for c in core)
    if "@" in core:
        names.append("at")
        key = core.split("@")[0].lower() + "@"
        if _emails(core) == [(0, len(core))]:
            names.append("email_shape")
            whole = 1
    elif n >= MIN_KEY_DIGITS:
        key = digits[-MIN_KEY_DIGITS:]
    if not letters and n:
        spans = base_spans(core)
        for kind in ("ip", "card", "phone"):
            if spans[kind] == [(0, len(core))]:
                whole = LABELS.index(kind)
        names += ["ip_shape"] * (whole == 2) + ["only_digits"] * (n == len(core)) + ["luhn"] * (13 <= n <= 19 and luhn(digits))
    names.append("short_number" if n <= 3 else "mid_number" if n <= 8 else "phone_number" if n <= 12 else "card_number" if n <= 19 else "long_number")
    names += ["plus"] * token.startswith("+") + ["has_letter"] * letters + ["dotted"] * ("." in core) + ["dashed"] * ("-" in core) + ["brackets"] * ("(" in token)
    names += ["hexlike"] * (letters and bool(re.fullmatch("[0-9a-fA-F]+", core))) + ["beside_before"] * before + ["beside_after"] * after
    names += ["first_upper"] * token[:1].isupper() + ["slash"] * ("/" in core) + ["equals"] * ("=" in token)
    return [_F[x] for x in names], whole, key


def read_nodes(text: str, base: dict[str, list[Span]], doc: int, into: Nodes) -> None:
    """Add the nodes of one text."""
    words, seen = [], 0
    for number, m in enumerate(_WORD.finditer(text)):
        if _NODE.search(m[0]):
            words.append((number, m.start(), m.end()))
    marks = sorted((a, b, LABELS.index(k)) for k, spans in base.items() for a, b in spans)
    for k, (number, a, b) in enumerate(words):
        token = text[a:b]
        lead = len(token) - len(token.lstrip(_TRIM))
        core = token.strip(_TRIM)
        if not core:
            core, lead = token, 0
        while seen < len(marks) and marks[seen][1] <= a:
            seen += 1
        label = next((mark[2] for mark in marks[seen : seen + 4] if mark[0] < b and mark[1] > a), -1)
        before = k > 0 and words[k - 1][0] == number - 1
        after = k + 1 < len(words) and words[k + 1][0] == number + 1
        features, whole, key = _describe(core, token, before, after)
        into.doc.append(doc)
        into.start.append(a + lead)
        into.end.append(a + lead + len(core))
        into.word.append(number)
        into.label.append(label)
        into.features.append(features)
        into.whole.append(whole)
        into.key.append(key)
    _name_rows(text, words, into)


def _name_rows(text: str, words: list[tuple[int, int, int]], into: Nodes) -> None:
    """Numbers written in groups: adjacent tokens of digits alone, without a key of their own, get that of all their digits."""
    first = len(into.key) - len(words)
    row: list[int] = []
    for k in range(len(words) + 1):
        plain = k < len(words) and not into.key[first + k] and not any(c.isalpha() or c == "@" for c in text[words[k][1] : words[k][2]])
        if row and (not plain or words[k][0] != words[row[-1]][0] + 1):
            digits = _digits("".join(text[words[j][1] : words[j][2]] for j in row))
            if len(row) > 1 and len(digits) >= MIN_KEY_DIGITS:
                for place, j in enumerate(reversed(row)):
                    into.key[first + j] = f"{digits[-MIN_KEY_DIGITS:]}/{place}" if place else digits[-MIN_KEY_DIGITS:]
            row = []
        if plain:
            row.append(k)


def empty_nodes() -> Nodes:
    return Nodes([], [], [], [], [], [], [], [])


def edges(nodes: Nodes) -> tuple[np.ndarray, np.ndarray]:
    """Chain links of adjacent tokens, and skip links of tokens with one key to the next of them and to the first, as index pairs."""
    chain, skip, last, lead = [], [], {}, {}
    for k in range(len(nodes.doc)):
        if k and nodes.doc[k - 1] == nodes.doc[k] and nodes.word[k - 1] == nodes.word[k] - 1:
            chain.append((k - 1, k))
        if nodes.key[k]:
            name = nodes.doc[k], nodes.key[k]
            if name in last:
                skip.append((last[name], k))
                if lead[name] != last[name]:
                    skip.append((lead[name], k))
            last[name] = k
            lead.setdefault(name, k)
    shape = lambda x: np.array(x, np.int64).reshape(-1, 2)
    return shape(chain), shape(skip)


@dataclass
class Field:
    """Potentials: labels by features, labels of neighbours, labels of alike tokens."""

    unary: np.ndarray
    chain: np.ndarray
    skip: np.ndarray


def marginals(nodes: Nodes, field: Field, rounds: int = ROUNDS, damping: float = 0.3) -> np.ndarray:
    """Label probabilities of each node by loopy message passing over all links at once."""
    n, m = len(nodes.doc), len(LABELS)
    local = np.stack([field.unary[f].sum(axis=0) for f in nodes.features])
    known = np.array(nodes.label)
    local[known >= 0] -= 30
    local[known >= 0, known[known >= 0]] += 60
    chain, skip = edges(nodes)
    pairs = np.concatenate([chain, skip])
    if len(pairs):
        weight = np.concatenate([np.broadcast_to(field.chain, (len(chain), m, m)), np.broadcast_to(field.skip, (len(skip), m, m))])
        source = np.concatenate([pairs[:, 0], pairs[:, 1]])
        target = np.concatenate([pairs[:, 1], pairs[:, 0]])
        weight = np.concatenate([weight, weight.transpose(0, 2, 1)])
        twin = np.concatenate([np.arange(len(pairs)) + len(pairs), np.arange(len(pairs))])
        message = np.zeros((len(source), m))
        for _ in range(rounds):
            belief = local.copy()
            np.add.at(belief, target, message)
            out = belief[source] - message[twin]
            fresh = np.logaddexp.reduce(out[:, :, None] + weight, axis=1)
            fresh -= fresh.max(axis=1, keepdims=True)
            change = np.abs(fresh - message).max()
            message = damping * message + (1 - damping) * fresh
            if change < SETTLED:
                break
        np.add.at(local, target, message)
    local -= local.max(axis=1, keepdims=True)
    p = np.exp(local)
    return p / p.sum(axis=1, keepdims=True)


def _added(nodes: Nodes, p: np.ndarray, base: list[dict[str, list[Span]]], min_probability: float) -> list[list[tuple[int, int, int]]]:
    """Spans (label, start, end) of likely tokens that touch no base span, by document."""
    out: list[list[tuple[int, int, int]]] = [[] for _ in base]
    best = p[:, 1:].argmax(axis=1) + 1
    take = (p[np.arange(len(p)), best] >= min_probability) & (np.array(nodes.label) < 0)
    open_: tuple[int, int, int] | None = None  # document, word, label of the span that may go on
    for k in np.flatnonzero(take).tolist():
        doc, label = nodes.doc[k], int(best[k])
        alone = nodes.whole[k] == label
        if open_ == (doc, nodes.word[k] - 1, label) and not alone:
            out[doc][-1] = (label, out[doc][-1][1], nodes.end[k])
        else:
            out[doc].append((label, nodes.start[k], nodes.end[k]))
        open_ = None if alone else (doc, nodes.word[k], label)
    return out


def find(texts: list[str], field: Field | None, min_probability: float = MIN_PROBABILITY) -> list[tuple[dict[str, list[Span]], dict[str, list[Span]]]]:
    """Base spans and all spans of each text."""
    base = [base_spans(t) if _NODE.search(t) else {k: [] for k in KINDS} for t in texts]
    every = [{k: list(v) for k, v in b.items()} for b in base]
    if field is None:
        return list(zip(base, every))
    nodes = empty_nodes()
    for k, (text, spans) in enumerate(zip(texts, base)):
        if _NODE.search(text):
            read_nodes(text, spans, k, nodes)
    if nodes.doc:
        for k, spans in enumerate(_added(nodes, marginals(nodes, field), base, min_probability)):
            for label, a, b in spans:
                every[k][LABELS[label]].append((a, b))
            if spans:
                every[k] = {kind: sorted(v) for kind, v in every[k].items()}
    return list(zip(base, every))


def spans_text(spans: dict[str, list[Span]]) -> str:
    """``kind:start:end`` by kind, then start, joined by commas."""
    return ",".join(f"{kind}:{a}:{b}" for kind in KINDS for a, b in sorted(spans[kind]))


def _sample_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for part in runs(batch, "text"):
            rows = []
            for turn, text in zip(part.column("turn").to_pylist(), part.column("text").to_pylist()):
                nodes = empty_nodes()
                if _NODE.search(text):
                    spans = base_spans(text)
                    if any(spans.values()):
                        read_nodes(text, spans, 0, nodes)
                chain, skip = edges(nodes)
                near: list[list[int]] = [[] for _ in nodes.doc]
                alike: list[list[int]] = [[] for _ in nodes.doc]
                truth = [max(x, 0) for x in nodes.label]
                for pairs, lists in ((chain, near), (skip, alike)):
                    for a, b in pairs.tolist():
                        lists[a].append(truth[b])
                        lists[b].append(-1 - truth[a] if lists is near else truth[a])
                rows += zip([turn] * len(truth), range(len(truth)), truth, nodes.features, near, alike)
            columns = list(zip(*rows)) or [[]] * 6
            kinds = (pa.int64(), pa.int64(), pa.int32(), *(pa.list_(pa.int32()),) * 3)
            yield pa.RecordBatch.from_arrays([pa.array(list(c), k) for c, k in zip(columns, kinds)], ["turn", "at", "label", "features", "near", "alike"])


def fit(docs: DataFrame, text_col: str = "text", sample_docs: int = SAMPLE_DOCS, sample_tokens: int = SAMPLE_TOKENS, steps: int = 300) -> Field | None:
    """Pseudo-likelihood weights from at most ``sample_docs`` different texts with digits or ``@``.

    Hashes of texts are sampled first; only the sampled texts move, one copy of each.
    """
    rows = docs.select(F.col(text_col).cast("string").alias("text")).where(F.col("text").rlike("@|[0-9]{2}")).withColumn("key", F.xxhash64("text"))
    keys = sampled_keys(rows, F.col("key"), sample_docs)
    texts = rows.join(F.broadcast(keys), "key").groupBy("turn", "key").agg(F.min("text").alias("text")).select("turn", "text")
    tokens = texts.mapInArrow(_sample_batches, "turn long, at long, label int, features array<int>, near array<int>, alike array<int>")
    got = tokens.orderBy("turn", "at").limit(sample_tokens).toPandas()
    if not len(got) or not (got["label"] > 0).any():
        return None
    n, m, f = len(got), len(LABELS), len(_FEATURES)
    truth = got["label"].to_numpy()
    x = np.zeros((n, f + 3 * m))
    for k, (features, near, alike) in enumerate(zip(got["features"], got["near"], got["alike"])):
        x[k, list(features)] = 1
        for label in near:
            x[k, f + label if label >= 0 else f + m - 1 - label] += 1
        for label in alike:
            x[k, f + 2 * m + label] += 1
    bare = x.copy()
    bare[:, _TELLING] = 0
    x, truth = np.concatenate([x, bare]), np.concatenate([truth, truth])
    alike = _regress(np.concatenate([np.ones((len(x), 1)), x[:, f + 2 * m :] > 0], axis=1), truth, steps)[1:]
    w = _regress(x[:, : f + 2 * m], truth, steps)
    after, before = w[f : f + m], w[f + m :]
    return Field(w[:f], (after.T + before) / 2, (alike + alike.T) / 2)


def _regress(x: np.ndarray, truth: np.ndarray, steps: int) -> np.ndarray:
    """Weights of a softmax regression whose classes count by the square root of how frequent they are."""
    m, n = len(LABELS), max(len(x), 1)
    order = np.lexsort((*x.T, truth))
    x, truth = x[order].astype(float), truth[order]
    target = np.eye(m)[truth]
    share = (target.sum(axis=0) + 1) / n
    weight = (1 / np.sqrt(share))[truth]
    weight /= max(weight.mean(), 1e-12) if len(weight) else 1
    w = np.zeros((x.shape[1], m))
    speed = np.zeros_like(w)
    scale = np.full_like(w, 1e-8)
    for step in range(1, steps + 1):
        z = x @ w
        z -= z.max(axis=1, keepdims=True)
        p = np.exp(z)
        p /= p.sum(axis=1, keepdims=True)
        g = x.T @ ((p - target) * weight[:, None]) / n + 1e-4 * w
        speed = 0.9 * speed + 0.1 * g
        scale = 0.99 * scale + 0.01 * g * g
        w -= 0.1 * (speed / (1 - 0.9**step)) / (np.sqrt(scale / (1 - 0.99**step)) + 1e-8)
    return w


def _find_batches(field: Field | None, min_probability: float, keep: int):
    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in runs(batch, "text"):
                found = find([t or "" for t in part.column("text").to_pylist()], field, min_probability)
                counts = [pa.array([len(b[k]) for b, _ in found], pa.int64()) for k in KINDS]
                digest = pa.array([hashlib.sha256(spans_text(b).encode()).hexdigest() for b, _ in found], pa.string())
                texts = pa.array([spans_text(e) for _, e in found], pa.string())
                names = [*part.schema.names[:keep], *[f"n_{k}" for k in KINDS], "base_sha256", "spans"]
                yield pa.RecordBatch.from_arrays([*[part.column(k) for k in range(keep)], *counts, digest, texts], names)

    return work


def detect(docs: DataFrame, text_col: str = "text", keep: tuple[str, ...] = ("doc_id",), field: Field | None = None, min_probability: float = MIN_PROBABILITY) -> DataFrame:
    """The columns ``keep`` with base counts and digest, and all spans as ``kind:start:end`` text."""
    field = field if field is not None else fit(docs, text_col)
    rows = docs.select(*[F.col(k).alias(f"k{i}") for i, k in enumerate(keep)], F.col(text_col).cast("string").alias("text"))
    kinds = "".join(f"k{i} {docs.schema[k].dataType.simpleString()}, " for i, k in enumerate(keep))
    counts = "".join(f"n_{k} long, " for k in KINDS)
    found = rows.mapInArrow(_find_batches(field, min_probability, len(keep)), f"{kinds}{counts}base_sha256 string, spans string")
    return found.select(*[F.col(f"k{i}").alias(k) for i, k in enumerate(keep)], *[f"n_{k}" for k in KINDS], "base_sha256", "spans")


def mask(text: str, spans: dict[str, list[Span]]) -> str:
    """The text with every span as ``<KIND>``; spans that overlap become one, named by the earliest."""
    marks = sorted((a, b, kind) for kind, v in spans.items() for a, b in v)
    out, at, k = [], 0, 0
    while k < len(marks):
        a, b, kind = marks[k]
        k += 1
        while k < len(marks) and marks[k][0] < b:
            b = max(b, marks[k][1])
            k += 1
        out += [text[at:a], f"<{kind.upper()}>"]
        at = b
    return "".join([*out, text[at:]])


def redact(docs: DataFrame, text_col: str = "text", length_col: str | None = "n_chars", field: Field | None = None, min_probability: float = MIN_PROBABILITY) -> DataFrame:
    """``docs`` with personal data masked in its texts and, where there is one, the length column brought up to date; null stays null."""
    bounded_batches(docs.sparkSession)
    field = field if field is not None else fit(docs, text_col)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            place = batch.schema.get_field_index(text_col)
            for part in runs(batch, text_col):
                texts = part.column(place).to_pylist()
                found = find([t or "" for t in texts], field, min_probability)
                new = [t if t is None or not any(e.values()) else mask(t, e) for t, (_, e) in zip(texts, found)]
                yield part.set_column(place, part.schema.field(place), pa.array(new, part.schema.field(place).type))

    out = docs.mapInArrow(work, docs.schema)
    if length_col and length_col in docs.columns:
        out = out.withColumn(length_col, F.coalesce(F.length(text_col).cast(docs.schema[length_col].dataType), F.col(length_col)))
    return out.select(*docs.columns)
