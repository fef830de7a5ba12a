"""Main text of web pages by site style trees.

All pages of a host are merged into one tree: a node is a chain of element labels (tag and
classes), and it counts how its occurrences look (the sequence of child labels) and what
text they hold. A node whose looks or texts are spread over many values, measured by
entropy over the logarithm of its occurrences, matters; one that is the same everywhere is
template. A node's composite importance is the mean over its subtree, down to ``REACH`` steps,
each step counting ``decay`` times less, each node by its occurrences. Branches whose composite
importance is below ``max_importance`` are removed from every page of the host; inside an
article or main element the bound is ``max_inside``, which only near-constant branches miss.

What importance cannot see is a menu or an advert whose words change from page to page. So
elements that HTML itself sets apart (nav, footer, aside, form and so on) go on any host, and
so do elements of which a whole class or id is such a name (``comment-list``, not ``share-price``),
except the article, main and body elements, and blocks of running text. The page's article or
main element, if it has one, bounds the text. ``names=False`` switches all this off and leaves
importance alone to decide.

Defined cases: null html gives the empty text; a page without a host belongs to the empty
host; on hosts with few pages (``min_occurrences``) importance says nothing; if it would remove
all text of a page it removes nothing there; repeated pages repeat; unclosed and stray tags
are tolerated; depth is unbounded.
"""

from __future__ import annotations

import html as html_lib
import re
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tightgraph.llm.batches import runs
from tightgraph.session import cut_lineage

#: Steps down a subtree that count for a node's composite importance.
REACH = 24
#: Template nodes that are sent to all tasks; more go by a join.
BROADCAST_NODES = 1_000_000
_STYLE, _CONTENT, _ABOVE = 0, 1, 2

_TOKEN = re.compile(
    r"<(?:!--(?:.*?--!?>|.*)|(?:[!?]|/(?=[^a-zA-Z]))[^>]*+>?|(/?)([a-zA-Z][^\s/>]*+)((?:[^>\"']|\"[^\"]*+\"|'[^']*+')*+|[^>]*+)>)", re.S
)
_ATTR = re.compile(r"([^\s=/>\"']+)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?")
_HOST = re.compile(r"^\s*(?:[a-zA-Z][a-zA-Z0-9+.-]*:)?//(?:[^/?#@]*@)?([^/?#:]*)")
# Element and role names of the HTML standard, and usual class names.
_VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
_RAW = frozenset("script style textarea title xmp iframe noembed noframes".split())
_BLOCK = frozenset(
    "address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 head header "
    "hgroup hr html legend li main menu nav ol optgroup option p pre section select summary table tbody td tfoot th thead title tr ul".split()
)
_NEVER = frozenset(
    "head title script style noscript template nav footer aside form button select textarea input label fieldset menu dialog iframe object embed applet svg canvas "
    "audio video map xmp noembed noframes".split()
)
_ROLES = frozenset("navigation banner contentinfo search complementary dialog alertdialog alert menu menubar form".split())
_NAMES = frozenset(
    "ad ads adv advert adverts advertisement advertising banner sponsor sponsored sponsors promo promotion nav navbar navigation menu menus breadcrumb breadcrumbs pagination pager "
    "sidebar aside footer masthead cookie cookies consent gdpr notice notices alert popup modal overlay newsletter subscribe subscription signup login share sharing social "
    "related recommended comment comments commentlist disqus respond replies toolbar widget widgets hidden".split()
)
#: Words that may stand beside one of these names in a class or id.
_BESIDE = frozenset("area bar block box button buttons container content form group holder inner item items link links list main outer panel section slot top bottom left right unit wrap wrapper".split())
#: Blocks of running text, which a class name alone does not condemn.
_PROSE = frozenset("p h1 h2 h3 h4 h5 h6 blockquote pre li dt dd td th figcaption".split())
#: Never shown as text, whatever decides about the rest.
_UNSHOWN = frozenset("head title script style noscript template textarea select iframe object embed svg canvas xmp noembed noframes".split())
_CLOSED_BY = {
    "li": frozenset(["li"]), "dt": frozenset(["dt", "dd"]), "dd": frozenset(["dt", "dd"]), "tr": frozenset(["tr"]), "td": frozenset(["td", "th", "tr"]),
    "th": frozenset(["td", "th", "tr"]), "option": frozenset(["option", "optgroup"]), "head": frozenset(["body"]),
}
_STOPS = frozenset("ul ol dl table select html body article section div main".split())
_END_SCRIPT = {tag: re.compile(f"</{tag}", re.I) for tag in _RAW}


def host_of(url: str | None) -> str:
    found = _HOST.match(url or "")
    return found[1].lower() if found else ""


def condemned(name: str) -> bool:
    """Whether a class or id says by all its words that it is no main text."""
    words = [w for w in re.split(r"[^a-z]+", name) if w]
    return any(w in _NAMES for w in words) and all(w in _NAMES or w in _BESIDE for w in words)


class _Open:
    __slots__ = ("tag", "label", "skip", "main", "key", "keys", "kids", "said")

    def __init__(self, tag, label, skip, main, key, keys):
        self.tag, self.label, self.skip, self.main, self.key, self.keys = tag, label, skip, main, key, keys
        self.kids, self.said = [], []


class Walker:
    """One pass over a page: its text blocks and, if asked for, its nodes with looks and texts.

    ``template`` has the nodes of low importance, and of those that are near-constant the
    complement as well.
    """

    def __init__(self, host: str, template: frozenset | set = frozenset(), nodes: bool = False, names: bool = True):
        self.host, self.template, self.nodes, self.names = host, template, nodes, names
        self.blocks: list[tuple[bool, bool, str]] = []  # in article, removed by importance, text
        self.seen: list[tuple[tuple[int, ...], str, str]] = []  # keys upward, look, text
        self.buffer: list[str] = []
        root = _Open("", "", 0, False, 0, ())
        self.stack = [root]

    def read(self, page: str) -> Walker:
        at, n = 0, len(page)
        while at < n:
            lt = page.find("<", at)
            if lt < 0:
                self._text(page[at:])
                break
            if lt > at:
                self._text(page[at:lt])
            token = _TOKEN.match(page, lt)
            if token is None:
                self._text("<")
                at = lt + 1
                continue
            at = token.end()
            tag = token[2]
            if tag is None:
                continue
            tag = tag.lower()
            if token[1]:
                self._end(tag)
            elif tag in _RAW:
                close = _END_SCRIPT[tag].search(page, at)
                at = close.start() if close else n
                self._start(tag, token[3])
            else:
                self._start(tag, token[3])
                if token[3].endswith("/") and tag in ("svg", "path"):
                    self._end(tag)
        while len(self.stack) > 1:
            self._pop()
        self._flush()
        return self

    def _text(self, raw: str) -> None:
        top = self.stack[-1]
        if top.skip == 1 and not self.nodes:
            return
        text = html_lib.unescape(raw) if "&" in raw else raw
        if self.nodes:
            top.said.append(text)
        if top.skip != 1:
            self.buffer.append(text)

    def _flush(self) -> None:
        if self.buffer:
            text = " ".join("".join(self.buffer).split())
            if text:
                top = self.stack[-1]
                self.blocks.append((top.main, top.skip == 2, text))
            self.buffer = []

    def _start(self, tag: str, raw_attrs: str) -> None:
        if tag == "br":
            self.buffer.append(" ")
            return
        block = tag in _BLOCK
        if block:
            self._flush()
            self._close_for(tag)
        if tag in _VOID:
            self.stack[-1].kids.append(tag)
            return
        names, role, concealed, named = (), "", False, False
        if "=" in raw_attrs or "hidden" in raw_attrs:
            attrs = {k.lower(): a or b or c or "" for k, a, b, c in _ATTR.findall(raw_attrs)}
            classes = attrs.get("class", "").lower().split()
            role = attrs.get("role", "").lower()
            names = tuple(sorted({re.sub(r"\d+", "", c) for c in classes}))
            concealed = "hidden" in attrs or attrs.get("aria-hidden") == "true"
            named = tag not in _PROSE and any(map(condemned, (*classes, attrs.get("id", "").lower())))
        top = self.stack[-1]
        label = ".".join((tag, *names))
        whole = tag in ("html", "body", "article", "main") or role == "main"
        main = top.main or tag in ("article", "main") or role == "main"
        key = 0
        if self.nodes or self.template:
            key = xxhash.xxh64_intdigest(f"{top.key if len(self.stack) > 1 else self.host}/{label}") >> 1
        apart = tag in _NEVER or role in _ROLES or (named and not whole) or (tag == "header" and not top.main)
        if top.skip == 1 or tag in _UNSHOWN or (concealed and not whole) or (apart and self.names):
            skip = 1
        elif top.skip == 2 or (not whole and (~key if top.main else key) in self.template):
            skip = 2
        else:
            skip = 0
        top.kids.append(label)
        keys = (key, *top.keys[:REACH]) if self.nodes else ()
        self.stack.append(_Open(tag, label, skip, main, key, keys))

    def _close_for(self, tag: str) -> None:
        for back in range(len(self.stack) - 1, 0, -1):
            open_tag = self.stack[back].tag
            if open_tag == "p" or tag in _CLOSED_BY.get(open_tag, ()):
                while len(self.stack) > back:
                    self._pop()
                if open_tag != "td" and open_tag != "th":
                    return
            elif open_tag in _STOPS:
                return

    def _end(self, tag: str) -> None:
        if tag in _BLOCK:
            self._flush()
        for back in range(len(self.stack) - 1, 0, -1):
            if self.stack[back].tag == tag:
                while len(self.stack) > back:
                    self._pop()
                return
            if tag not in _BLOCK and self.stack[back].tag in _BLOCK:
                return

    def _pop(self) -> None:
        top = self.stack[-1]
        if top.tag in _BLOCK or top.skip != self.stack[-2].skip:
            self._flush()
        self.stack.pop()
        if self.nodes and top.keys:
            self.seen.append((top.keys, " ".join(top.kids), " ".join("".join(top.said).split())))

    def text(self) -> str:
        """The article's blocks if it has any, else all; those that importance removes go unless nothing is left."""
        blocks = self.names and [b for b in self.blocks if b[0]] or self.blocks
        kept = [t for _, gone, t in blocks if not gone] or [t for _, _, t in blocks]
        return "\n".join(kept)


def _tree_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for part in runs(batch, "html"):
            tally: Counter[tuple[int, int, int]] = Counter()
            for host, page in zip(part.column("host").to_pylist(), part.column("html").to_pylist()):
                for keys, look, said in Walker(host, nodes=True).read(page or "").seen:
                    tally[keys[0], _STYLE, _short(look)] += 1
                    if said:
                        tally[keys[0], _CONTENT, _short(said)] += 1
                    for up, key in enumerate(keys):
                        tally[keys[0], _ABOVE + up, key] = 1
            flat = np.array([(*k, n) for k, n in tally.items()], np.int64).reshape(-1, 4)
            yield pa.RecordBatch.from_arrays([pa.array(flat[:, k]) for k in range(4)], ["node", "kind", "value", "n"])


def _short(text: str) -> int:
    return xxhash.xxh64_intdigest(text.encode("utf-8", "surrogatepass")) >> 1


def importance(pages: DataFrame, decay: float = 0.9) -> DataFrame:
    """``node, occurrences, own, composite`` for every node of every host's merged tree; needs ``host`` and ``html``."""
    counts = pages.select("host", "html").mapInArrow(_tree_batches, "node long, kind long, value long, n long")
    merged = cut_lineage(counts.groupBy("node", "kind", "value").agg(F.sum("n").alias("n")))
    spread = lambda k: (
        F.sum(F.when(F.col("kind") == k, F.col("n"))),
        F.sum(F.when(F.col("kind") == k, F.col("n") * F.log("n"))),
    )

    def entropy(total, weighed):
        return F.when(total > 1, F.greatest(F.lit(0.0), (F.log(total) - weighed / total) / F.log(total))).otherwise(1.0)

    sums = merged.where(F.col("kind") < _ABOVE).groupBy("node").agg(
        *[c.alias(n) for c, n in zip((*spread(_STYLE), *spread(_CONTENT)), ("looks", "looks_log", "texts", "texts_log"))]
    )
    own = sums.select(
        "node",
        F.col("looks").alias("occurrences"),
        F.when(F.col("texts").isNotNull(), entropy(F.col("texts"), F.col("texts_log"))).otherwise(entropy(F.col("looks"), F.col("looks_log"))).alias("own"),
    )
    above = merged.where(F.col("kind") >= _ABOVE).select("node", F.col("value").alias("upper"), (F.col("kind") - _ABOVE).alias("steps"))
    weight = F.col("occurrences") * F.pow(F.lit(decay), F.col("steps"))
    composite = above.join(own, "node").groupBy("upper").agg((F.sum(weight * F.col("own")) / F.sum(weight)).alias("composite"))
    return own.join(composite.withColumnRenamed("upper", "node"), "node")


def _text_batches(template: np.ndarray | None, keep: int, names: bool):
    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shared = frozenset(template.tolist()) if template is not None else None
        for batch in batches:
            for part in runs(batch, "html"):
                own = part.column("template").to_pylist() if shared is None else None
                texts = []
                for k, (host, page) in enumerate(zip(part.column("host").to_pylist(), part.column("html").to_pylist())):
                    texts.append(Walker(host, shared if own is None else frozenset(own[k] or ()), names=names).read(page or "").text())
                yield pa.RecordBatch.from_arrays([*[part.column(k) for k in range(keep)], pa.array(texts, pa.string())], [*part.schema.names[:keep], "text"])

    return work


def _node_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for part in runs(batch, "html"):
            rows = set()
            for page_key, host, page in zip(*(part.column(c).to_pylist() for c in ("page_key", "host", "html"))):
                rows |= {(page_key, keys[0]) for keys, _, _ in Walker(host, nodes=True).read(page or "").seen}
            flat = np.array(sorted(rows), np.int64).reshape(-1, 2)
            yield pa.RecordBatch.from_arrays([pa.array(flat[:, 0]), pa.array(flat[:, 1])], ["page_key", "node"])


def extract(
    pages: DataFrame, html_col: str = "html", url_col: str = "url", keep: tuple[str, ...] = ("page_id", "url"), max_importance: float = 0.4,
    max_inside: float = 0.1, min_occurrences: int = 8, names: bool = True, broadcast_nodes: int = BROADCAST_NODES,
) -> DataFrame:
    """The columns ``keep`` with each page's main ``text``."""
    host = F.lower(F.regexp_extract(F.coalesce(F.col(url_col).cast("string"), F.lit("")), r"^\s*(?:[a-zA-Z][a-zA-Z0-9+.-]*:)?//(?:[^/?#@]*@)?([^/?#:]*)", 1))
    rows = pages.select(*[F.col(k).alias(f"k{i}") for i, k in enumerate(keep)], host.alias("host"), F.col(html_col).cast("string").alias("html"))
    tree = importance(rows)
    low = tree.where((F.col("occurrences") >= min_occurrences) & (F.col("composite") < max(max_importance, max_inside)))
    outside = low.where(F.col("composite") < max_importance).select("node", F.col("node").alias("mark"))
    template = cut_lineage(outside.unionByName(low.where(F.col("composite") < max_inside).select("node", F.bitwise_not("node").alias("mark"))))
    kinds = "".join(f"k{i} {pages.schema[k].dataType.simpleString()}, " for i, k in enumerate(keep))
    if template.count() <= broadcast_nodes:
        nodes = np.array([r["mark"] for r in template.collect()], np.int64)
        found = rows.mapInArrow(_text_batches(nodes, len(keep), names), f"{kinds}text string")
    else:
        keyed = rows.withColumn("page_key", F.xxhash64("host", "html"))
        by_page = keyed.mapInArrow(_node_batches, "page_key long, node long").join(template, "node").groupBy("page_key").agg(F.collect_set("mark").alias("template"))
        found = keyed.join(by_page, "page_key", "left").select(*rows.columns, "template").mapInArrow(_text_batches(None, len(keep), names), f"{kinds}text string")
    return found.select(*[F.col(f"k{i}").alias(k) for i, k in enumerate(keep)], "text")
