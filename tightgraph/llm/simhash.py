"""SimHash near-duplicate classes through a Gray-ordered hierarchical index.

A document's 64-bit fingerprint is the bitwise majority over the hashes of its word
shingles. Fingerprints within ``max_bits`` differing bits are linked; a class is a
connected component of links.

Finding links. Two 64-bit codes with at most three differing bits agree on at least one
of four bit segments, so each distinct code is dealt to four buckets (segment, value of
the segment). A bucket that is too large for one task is dealt again by four segments of
the bits that are still free, until every bucket is small; a bucket with few free bits is
small by necessity, since codes are distinct. Inside a bucket the codes are sorted by Gray
rank, so neighbours share many bits; runs of them form nodes that hold the bits all
members share (mask and pattern), runs of nodes form upper nodes, and the bucket is the
root. The self-join walks pairs of nodes from the root down and adds up differences on the
newly shared bits; a pair of nodes beyond the bound is dropped with everything below it.
A bucket gives back star edges of its local components, never its pairs, so a class of n
near copies costs O(n) rows.

Defined cases: null, empty and blank texts have fingerprint 0 and link like any other;
texts with fewer words than a shingle hash their whole word sequence; a null doc_id keeps
its row and counts for no minimum; repeated rows stay; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tightgraph.llm.batches import runs, utf8
from tightgraph.llm.representatives import keep_first
from tightgraph.operators.components import star_components
from tightgraph.session import cut_lineage

SEED = 42
#: Children of an index node.
FAN = 16
#: Codes that one bucket may hold before it is dealt again by its free bits.
BUCKET_CODES = 20_000
#: Codes gathered before a task's complete buckets are joined.
GATHER = 100_000
_LANES = np.uint64(0x0101010101010101)


def shingle_hashes(raw: bytes, width: int) -> list[int]:
    """XXH64 of each shingle of an ASCII-lower-cased text, repeats included."""
    words = raw.lower().split()
    if not words:
        return []
    joined = b" ".join(words)
    if len(words) <= width:
        return [xxhash.xxh64_intdigest(joined, SEED)]
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    starts = np.concatenate(([0], ends[:-1] + 1))
    digest = xxhash.xxh64_intdigest
    return [digest(joined[a:b], SEED) for a, b in zip(starts[: len(words) - width + 1].tolist(), ends[width - 1 :].tolist())]


def majority_codes(hashes: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """Bitwise majority of each consecutive group of ``counts`` hashes; zero for empty groups.

    Eight shifted copies of the hashes hold one bit in each byte, so up to 255 hashes add
    up in one 64-bit word without a carry; those partial sums are then added by group.
    """
    out = np.zeros(len(counts), np.uint64)
    full = np.flatnonzero(counts)
    if not len(full):
        return out
    sizes = counts[full]
    starts = np.cumsum(sizes) - sizes
    cuts = -(-sizes // 255)
    owner = np.repeat(np.arange(len(full)), cuts)
    first_cut = np.cumsum(cuts) - cuts
    at = starts[owner] + 255 * (np.arange(len(owner)) - first_cut[owner])
    for shift in range(8):
        lanes = (hashes >> np.uint64(shift)) & _LANES
        partial = np.add.reduceat(lanes, at).view(np.uint8).reshape(-1, 8).astype(np.int64)
        ones = np.add.reduceat(partial, first_cut, axis=0)
        for byte in range(8):
            most = 2 * ones[:, byte] > sizes
            out[full[most]] |= np.uint64(1) << np.uint64(8 * byte + shift)
    return out


def _fingerprint_batches(width: int):
    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in runs(batch, "text"):
                lists = [shingle_hashes(raw, width) for raw in utf8(part, "text")]
                counts = np.fromiter(map(len, lists), np.int64, len(lists))
                flat = np.fromiter((h for one in lists for h in one), np.uint64, int(counts.sum()))
                codes = majority_codes(flat, counts).view(np.int64)
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("key"), pa.array(codes)], ["doc_id", "key", "code"])

    return work


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 3) -> DataFrame:
    """``doc_id, key, code``: a hash of each row's text and the signed 64-bit pattern of its fingerprint."""
    text = F.col(text_col).cast("string")
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), text.alias("text"), F.xxhash64(text).alias("key"))
    return rows.mapInArrow(_fingerprint_batches(width), "doc_id long, key long, code long")


def gray_rank(codes: np.ndarray) -> np.ndarray:
    """Place of each code in the order of the reflected binary code."""
    rank = codes.copy()
    for step in (1, 2, 4, 8, 16, 32):
        rank ^= rank >> np.uint64(step)
    return rank


def _expand(left: np.ndarray, right: np.ndarray, first: np.ndarray, size: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """All child pairs of the node pairs, of equal nodes only one of each unordered pair."""
    n = size[left] * size[right]
    owner = np.repeat(np.arange(len(left)), n)
    inner = np.arange(len(owner)) - np.repeat(np.cumsum(n) - n, n)
    across = size[right][owner]
    a = first[left][owner] + inner // across
    b = first[right][owner] + inner % across
    keep = (left[owner] != right[owner]) | (a <= b)
    return a[keep], b[keep], owner[keep]


class GrayIndex:
    """Nodes of shared masked bit patterns over Gray-sorted codes, one tree for each bucket."""

    def __init__(self, bucket: np.ndarray, codes: np.ndarray, fan: int = FAN):
        order = np.lexsort((gray_rank(codes), bucket))
        self.order, self.codes = order, codes[order]
        self.levels: list[dict[str, np.ndarray]] = []
        group, ones, zeros = bucket[order], self.codes, ~self.codes
        while True:
            head = np.flatnonzero(np.concatenate(([True], group[1:] != group[:-1])))
            within = np.arange(len(group)) - np.repeat(head, np.diff(np.append(head, len(group))))
            first = np.flatnonzero(within % fan == 0)
            ones, zeros = np.bitwise_and.reduceat(ones, first), np.bitwise_and.reduceat(zeros, first)
            self.levels.append({"first": first, "size": np.diff(np.append(first, len(group))), "mask": ones | zeros, "bits": ones})
            group = group[first]
            if len(first) == len(head):
                break

    def pairs(self, max_bits: int, block: int = 2048) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """Blocks of positions (in sorted order) of codes that differ in at most ``max_bits`` bits."""
        top = self.levels[-1]
        roots = np.arange(len(top["first"]))
        if len(self.levels) == 1:
            roots = roots[top["size"] > 1]
        stack = [(len(self.levels) - 1, roots[k : k + block], roots[k : k + block], np.zeros(min(block, len(roots) - k), np.int64)) for k in range(0, len(roots), block)]
        while stack:
            depth, left, right, spent = stack.pop()
            level = self.levels[depth]
            a, b, owner = _expand(left, right, level["first"], level["size"])
            known = (level["mask"][left] & level["mask"][right])[owner]
            if depth == 0:
                differ = spent[owner] + np.bitwise_count((self.codes[a] ^ self.codes[b]) & ~known)
                hit = (differ <= max_bits) & (a != b)
                yield a[hit], b[hit]
                continue
            below = self.levels[depth - 1]
            shared = below["mask"][a] & below["mask"][b]
            differ = spent[owner] + np.bitwise_count((below["bits"][a] ^ below["bits"][b]) & shared & ~known)
            hit = differ <= max_bits
            a, b, differ = a[hit], b[hit], differ[hit]
            stack += [(depth - 1, a[k : k + block], b[k : k + block], differ[k : k + block]) for k in range(0, len(a), block)]


def _settle(parent: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Union the pairs in a forest whose every node points at its root."""
    while len(a):
        ra, rb = parent[a], parent[b]
        apart = ra != rb
        a, b, ra, rb = a[apart], b[apart], ra[apart], rb[apart]
        np.minimum.at(parent, np.maximum(ra, rb), np.minimum(ra, rb))
        while (jumped := parent[parent]).tobytes() != parent.tobytes():
            parent = jumped
    return parent


def _star_edges(bucket: np.ndarray, codes: np.ndarray, max_bits: int) -> tuple[np.ndarray, np.ndarray]:
    index = GrayIndex(bucket, codes.view(np.uint64))
    parent = np.arange(len(codes))
    for a, b in index.pairs(max_bits):
        parent = _settle(parent, a, b)
    own = index.codes.view(np.int64)
    child = np.flatnonzero(parent != np.arange(len(parent)))
    return own[child], own[parent[child]]


def _edge_batches(max_bits: int):
    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held_keys: list[np.ndarray] = []
        held_codes: list[np.ndarray] = []

        def flush(everything: bool) -> Iterator[pa.RecordBatch]:
            keys = np.concatenate(held_keys)
            codes = np.concatenate(held_codes)
            change = np.flatnonzero(np.any(keys[1:] != keys[:-1], axis=1)) + 1
            end = len(keys) if everything else (int(change[-1]) if len(change) else 0)
            held_keys[:], held_codes[:] = [keys[end:]], [codes[end:]]
            if end:
                number = np.zeros(end, np.int64)
                number[change[change < end]] = 1
                src, dst = _star_edges(np.cumsum(number), codes[:end], max_bits)
                yield pa.RecordBatch.from_arrays([pa.array(src), pa.array(dst)], ["src", "dst"])

        for batch in batches:
            held_keys.append(np.column_stack([batch.column(c).to_numpy() for c in ("mask", "bits")]))
            held_codes.append(batch.column("code").to_numpy())
            if sum(map(len, held_codes)) >= GATHER:
                yield from flush(False)
        if held_codes and sum(map(len, held_codes)):
            yield from flush(True)

    return work


def _segments(free: list[int], parts: int) -> list[list[int]]:
    cuts = [len(free) * k // parts for k in range(parts + 1)]
    return [free[a:b] for a, b in zip(cuts, cuts[1:])]


def _mask_value(bits: list[int]) -> int:
    value = sum(1 << b for b in bits)
    return value - (1 << 64) if value >> 63 else value


def _deal(level: int, max_bits: int, coded: DataFrame) -> DataFrame:
    """One row for each segment: ``mask`` names the bits that a bucket fixes, ``bits`` their values.

    Level 0 cuts all 64 bits; a deeper level cuts the bits that the row's mask leaves free.
    The masks of a level are a small fixed set, so the choice is one map literal.
    """
    masks: list[list[int]] = [[]]
    choices: dict[int, list[int]] = {}
    for depth in range(level + 1):
        nxt = []
        for fixed in masks:
            free = [b for b in range(64) if b not in set(fixed)]
            made = [sorted(fixed + seg) for seg in _segments(free, max_bits + 1) if seg]
            if depth == level:
                choices[_mask_value(fixed)] = [_mask_value(m) for m in made]
            nxt += made
        masks = nxt
    table: Column = F.create_map(*[x for k, v in choices.items() for x in (F.lit(k).cast("long"), F.array(*[F.lit(m).cast("long") for m in v]))])
    dealt = coded.select("code", F.explode(F.element_at(table, F.col("mask"))).alias("mask"))
    return dealt.select("mask", F.col("mask").bitwiseAND(F.col("code")).alias("bits"), "code")


def code_links(codes: DataFrame, max_bits: int = 3, bucket_codes: int = BUCKET_CODES, max_levels: int = 5) -> DataFrame:
    """``src, dst``: star edges that connect just the distinct ``code`` values linked within ``max_bits``."""
    found: DataFrame | None = None
    rest = codes.select("code", F.lit(0).cast("long").alias("mask"))
    for level in range(max_levels):
        dealt = _deal(level, max_bits, rest)
        crowded = None
        if level + 1 < max_levels:
            crowded = cut_lineage(dealt.groupBy("mask", "bits").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > bucket_codes).select("mask", "bits"))
            if crowded.isEmpty():
                crowded = None
        ready = dealt if crowded is None else dealt.join(crowded, ["mask", "bits"], "left_anti")
        edges = ready.repartition("mask", "bits").sortWithinPartitions("mask", "bits").mapInArrow(_edge_batches(max_bits), "src long, dst long")
        found = edges if found is None else found.unionAll(edges)
        if crowded is None:
            break
        rest = dealt.join(crowded, ["mask", "bits"], "left_semi").select("code", "mask")
    return found.distinct()


def near_duplicate_classes(
    docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 3, max_bits: int = 3, bucket_codes: int = BUCKET_CODES
) -> DataFrame:
    """One row for each input row: ``doc_id, key, code, component, component_id``; ``key`` is a hash of the text, ``component`` a code of the class."""
    coded = cut_lineage(fingerprints(docs, id_col, text_col, width))
    distinct = coded.groupBy("code").agg(F.min("doc_id").alias("least_doc"))
    labels = star_components(code_links(distinct, max_bits, bucket_codes))
    classed = distinct.join(labels.select(F.col("node").alias("code"), "component"), "code", "left").select(
        "code", "least_doc", F.coalesce("component", "code").alias("component")
    )
    least = classed.groupBy("component").agg(F.min("least_doc").alias("component_id"))
    by_code = classed.join(least, "component").select("code", "component", "component_id")
    return coded.join(by_code, "code").select("doc_id", "key", "code", "component", "component_id")


def fingerprint_hex(code: Column) -> Column:
    """Sixteen lower-case hex digits of a signed 64-bit code."""
    return F.lower(F.lpad(F.hex(code), 16, "0"))


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """One row of ``docs`` for each class: the smallest id, of equal ids the smallest hash of the text.

    Rows with a null id stay only where no row of their class has an id.
    """
    return keep_first(docs, near_duplicate_classes(docs, id_col, text_col, **options), id_col, text_col)
