"""Main text of web pages by wrapper induction.

Pages are grouped by host, and within a host by layout: the set of its
sectioning elements with their classes. Of each group a few reference pages
with different markup are parsed and their DOM trees aligned pairwise by
simple tree matching. A node whose own text is the same in two aligned nodes
is a candidate; every page of the group is then read, and a candidate that
``OUTSIDE`` of the distinct pages have (``INSIDE`` within an article or main
element, so that passages which several articles quote stay) is template.
One page more than there are is counted against it: two pages alone can make
a template around articles, four within. Of a template node its own text
goes; what varies below it is content.

Elements that by name or role are navigation, page headers and footers,
sidebars, forms, scripts and styles also go, and those whose class says so.
Within an article a class counts only on containers and only if it names an
advert, comments of readers or the like (``SAYS_ADDED``); notices, tags and
legal lines there go if the template says so. The text comes from all
outermost article and main elements, else from the body.

References are those pages of a group with the least hash in each of
``REFERENCES`` classes of hashes of the markup, large pages last; finding
them and counting pages are plain aggregations, whatever share of all pages
a host has. Every page is extracted whole.

Nulls: null or empty markup gives an empty text; a null url is the host "".
Equal pages count once; repeated rows each give a row. Broken, deep or wide
markup never raises. Extra columns are dropped. An empty table gives no rows.
"""

from __future__ import annotations

import hashlib
import re
from html import unescape
from itertools import combinations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .exchange import SMALL_BYTES, bytes_at
from .scratch import cut

REFERENCES = 6
#: Shares of a group's distinct pages, and one more, that have a template's node.
OUTSIDE, INSIDE = 0.6, 0.8
#: Markup of more characters is a reference only where there is no other.
LARGE = 1 << 18
#: Cells of an alignment that is traced back in one piece.
CELLS = 1 << 20

# Element names by their role in HTML.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title noscript template iframe svg math xmp noembed".split())
BLOCK = frozenset("address article aside blockquote body center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul".split())
CLOSES_P = BLOCK - {"td", "th", "tr", "tbody", "thead", "tfoot", "body", "html", "legend", "dd", "dt", "li"}
SIBLINGS = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}, "p": {"p"}}
SCOPES = frozenset("ul ol dl table article section div body html main nav aside header footer form select blockquote".split())
NOT_TEXT = frozenset("head nav aside footer form button select input label dialog menu object audio video canvas map".split())
SAYS_NOT_TEXT = re.compile(
    r"(?:^|[\s_-])(?:ads?|advert\w*|adsense|banner|sponsor\w*|promo\w*|nav\w*|menu\w*|breadcrumbs?|sidebar\w*|side|aside|footer|header|masthead|cookies?|consent|gdpr|notice\w*|alert\w*|popup|modal|overlay|newsletter|subscri\w*|sign-?up|login|share|sharing|social\w*|related|recommend\w*|comments?|commentlist|respond|replies|disqus|pagination|pager|toolbar|skip|widget\w*|copyright|legal|disclaimer|tags?)(?:$|[\s_-])",
    re.I,
)
#: The same within an article, for containers only.
SAYS_ADDED = re.compile(r"(?:^|[\s_-])(?:ads?|advert\w*|adsense|sponsor\w*|promo\w*|nav|navigation|menu|breadcrumbs?|sidebar|cookies?|consent|popup|modal|newsletter|subscribe|share|sharing|social|related|comments?|commentlist|disqus|pagination|pager)(?:$|[\s_-])", re.I)
CONTAINERS = frozenset("div section ul ol dl table aside iframe ins".split())
ROLES = re.compile(r"""\brole\s*=\s*["']?(?:navigation|banner|contentinfo|complementary|search|form|dialog|alert|menu|menubar)""", re.I)
HIDDEN = re.compile(r"""\bhidden(?:\s|=|$)|aria-hidden\s*=\s*["']?true|display\s*:\s*none""", re.I)
TOKEN = re.compile(
    r"<!--.*?(?:--!?>|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*(?:>|\Z)|</?([a-zA-Z][^\s/>]*)((?:[^>\"']++|\"[^\"]*+\"|'[^']*+'|[\"'])*+)(?:>|\Z)",
    re.S,
)
NAMES = re.compile(r"""\b(?:class|id)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s>]+))""", re.I)


class Node:
    __slots__ = ("tag", "label", "kids", "up", "skip", "path", "within")

    def __init__(self, tag: str, attrs: str, up: Node | None):
        self.tag, self.up, self.kids = tag, up, []
        names = " ".join(a or b or c for a, b, c in NAMES.findall(attrs)) if attrs else ""
        self.label = f"{tag}.{names}" if names else tag
        inside = up is not None and up.within
        self.within = inside or tag in ("article", "main")
        named = names and tag not in ("body", "html", "main") and ((tag in CONTAINERS and SAYS_ADDED.search(names)) if inside else SAYS_NOT_TEXT.search(names) if tag != "article" else SAYS_ADDED.search(names))
        self.skip = tag in NOT_TEXT or (tag == "header" and not inside) or bool(named) or bool(attrs and (ROLES.search(attrs) or HIDDEN.search(attrs)))
        self.path = hash_of(f"{up.path if up else 0}/{self.label}")

    def elements(self) -> list[Node]:
        return [k for k in self.kids if not isinstance(k, str)]

    def own(self) -> str:
        return " ".join("".join(k if isinstance(k, str) else " " for k in self.kids).split())

    def nodes(self):
        stack = [self]
        while stack:
            n = stack.pop()
            yield n
            stack.extend(reversed(n.elements()))


_paths: dict[str, int] = {}


def hash_of(said: str) -> int:
    got = _paths.get(said)
    if got is None:
        got = int.from_bytes(hashlib.blake2b(said.encode("utf-8", "replace"), digest_size=8).digest(), "big", signed=True)
        if len(_paths) < 20_000 and len(said) < 200:
            _paths[said] = got
    return got


def parse(html: str | None) -> Node:
    """A tree of any markup, by the implied ends that matter for text."""
    html = html or ""
    root = here = Node("html", "", None)
    at = 0
    raw_until = -1
    for m in TOKEN.finditer(html):
        a, b = m.span()
        if a < raw_until:
            continue
        if at < a and (said := html[at:a]):
            here.kids.append(unescape(said) if "&" in said else said)
        at = b
        name = m[1]
        if name is None:
            continue
        tag = name.lower()
        if html[a + 1] == "/":
            n = here
            while n is not None and n.tag != tag:
                n = None if n.tag in SCOPES and tag not in SCOPES else n.up
            if n is not None and n is not root:
                here = n.up
            continue
        if tag == "html":
            continue
        if tag in CLOSES_P or tag in SIBLINGS:
            ends = SIBLINGS.get(tag, {"p"})
            n = here
            while n is not None and n.tag not in ends and n.tag not in SCOPES:
                n = n.up
            if n is not None and n.tag in ends and n.up is not None:
                here = n.up
                if here.tag in ends and tag == "tr" and here.up is not None:
                    here = here.up
        if tag in RAW:
            if not m[2].rstrip().endswith("/"):
                end = re.compile(rf"</{re.escape(tag)}[^>]*>", re.I).search(html, b)
                raw_until = at = end.end() if end else len(html)
            continue
        if tag in VOID:
            here.kids.append(" " if tag == "br" else Node(tag, m[2], here))
            continue
        node = Node(tag, m[2], here)
        here.kids.append(node)
        here = node
    if at < len(html):
        rest = html[at:]
        here.kids.append(unescape(rest) if "&" in rest else rest)
    return root


class Matcher:
    """Simple tree matching of trees that share their equal subtrees.

    Subtrees alike in labels are one shape. The similarity of two shapes is 0
    if their labels differ, else one more than the best alignment of their
    children in order. Equal heads and tails of children align one to one in
    some best alignment, so only what lies between them needs a table; a
    table is a row of numbers at a time, and is traced back by halves.
    """

    def __init__(self) -> None:
        self.names: dict[tuple, int] = {}
        self.label: list[str] = []
        self.kids: list[np.ndarray] = []
        self.size: list[int] = []
        self.known: dict[tuple[int, int], int] = {}

    def shape(self, root: Node) -> dict[int, int]:
        """The shape of every node, by id()."""
        of: dict[int, int] = {}
        for n in reversed(list(root.nodes())):  # children come before their parents
            kids = tuple(of[id(k)] for k in n.elements())
            key = (n.label, kids)
            got = self.names.get(key)
            if got is None:
                got = self.names[key] = len(self.label)
                self.label.append(n.label)
                self.kids.append(np.array(kids, np.int64))
                self.size.append(1 + sum(self.size[k] for k in kids))
            of[id(n)] = got
        return of

    @staticmethod
    def trimmed(x: np.ndarray, y: np.ndarray) -> tuple[int, int]:
        """Lengths of the equal heads and of the equal tails after them."""
        m = min(len(x), len(y))
        differ = np.flatnonzero(x[:m] != y[:m])
        head = int(differ[0]) if len(differ) else m
        differ = np.flatnonzero(x[len(x) - m + head :][::-1] != y[len(y) - m + head :][::-1]) if head < m else np.zeros(0, np.int64)
        return head, (int(differ[0]) if len(differ) else m - head) if head < m else 0

    def similarity(self, a: int, b: int) -> int:
        stack = [(a, b)]
        while stack:
            a, b = stack[-1]
            if (a, b) in self.known:
                stack.pop()
                continue
            if a == b or self.label[a] != self.label[b]:
                self.known[a, b] = self.size[a] if a == b else 0
                stack.pop()
                continue
            x, y = self.kids[a], self.kids[b]
            head, tail = self.trimmed(x, y)
            p, q = x[head : len(x) - tail], y[head : len(y) - tail]
            first, second = np.unique(p).tolist(), np.unique(q).tolist()
            missing = [(i, j) for i in first for j in second if (i, j) not in self.known]
            if missing:
                for i, j in missing:
                    if self.label[i] == self.label[j] and i != j:
                        stack.append((i, j))
                    else:
                        self.known[i, j] = self.size[i] if i == j else 0
                continue
            same = sum(self.size[k] for k in x[:head].tolist()) + sum(self.size[k] for k in x[len(x) - tail :].tolist() if tail)
            self.known[a, b] = 1 + same + (int(self.last_row(*self.weights(p, q))[-1]) if len(p) and len(q) else 0)
            stack.pop()
        return self.known[a, b]

    def weights(self, p: np.ndarray, q: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Similarities of distinct shapes, and which of them each child has."""
        first, i = np.unique(p, return_inverse=True)
        second, j = np.unique(q, return_inverse=True)
        return np.array([[self.known[x, y] for y in second.tolist()] for x in first.tolist()], np.int64).reshape(len(first), len(second)), i, j

    @staticmethod
    def last_row(w: np.ndarray, i: np.ndarray, j: np.ndarray) -> np.ndarray:
        """Best sums of all of ``i`` with each beginning of ``j``."""
        row = np.zeros(len(j) + 1, np.int64)
        for a in i.tolist():
            row[1:] = np.maximum.accumulate(np.maximum(row[1:], row[:-1] + w[a][j]))
        return row

    def aligned(self, p: np.ndarray, q: np.ndarray) -> list[tuple[int, int]]:
        """Places of a best alignment of two runs of children, in space linear in their lengths."""
        w, i, j = self.weights(p, q)
        out, stack = [], [(0, len(i), 0, len(j))]
        while stack:
            a, b, c, d = stack.pop()
            if b - a == 0 or d - c == 0:
                continue
            if b - a == 1:
                row = w[i[a]][j[c:d]]
                if row.max() > 0:
                    out.append((a, c + int(row.argmax())))
                continue
            if (b - a) * (d - c) <= CELLS:
                out += [(a + x, c + y) for x, y in self.traced(w, i[a:b], j[c:d])]
                continue
            mid = (a + b) // 2
            upper = self.last_row(w, i[a:mid], j[c:d])
            lower = self.last_row(w, i[mid:b][::-1], j[c:d][::-1])[::-1]
            cut = c + int((upper + lower).argmax())
            stack += [(a, mid, c, cut), (mid, b, cut, d)]
        return out

    @staticmethod
    def traced(w: np.ndarray, i: np.ndarray, j: np.ndarray) -> list[tuple[int, int]]:
        rows = np.zeros((len(i) + 1, len(j) + 1), np.int64)
        for r, a in enumerate(i.tolist()):
            rows[r + 1, 1:] = np.maximum.accumulate(np.maximum(rows[r, 1:], rows[r, :-1] + w[a][j]))
        out, r, c = [], len(i), len(j)
        while r and c:
            if rows[r, c] == rows[r - 1, c]:
                r -= 1
            elif rows[r, c] == rows[r, c - 1]:
                c -= 1
            else:
                r, c = r - 1, c - 1
                out.append((r, c))
        return out

    def match(self, a: Node, b: Node, of_a: dict[int, int], of_b: dict[int, int]) -> tuple[int, list[tuple[Node, Node]]]:
        """Size of the largest common top-down tree of a and b that keeps the order of siblings, and its pairs."""
        total = self.similarity(of_a[id(a)], of_b[id(b)])
        pairs, stack = [], [(a, b)] if total else []
        while stack:
            n, m = stack.pop()
            pairs.append((n, m))
            x, y = n.elements(), m.elements()
            p, q = self.kids[of_a[id(n)]], self.kids[of_b[id(m)]]
            head, tail = self.trimmed(p, q)
            stack += zip(x[:head], y[:head], strict=True)
            if tail:
                stack += zip(x[-tail:], y[-tail:], strict=True)
            p, q = p[head : len(p) - tail], q[head : len(q) - tail]
            if len(p) and len(q):
                for i in set(p.tolist()):
                    for j in set(q.tolist()):
                        self.similarity(i, j)
                stack += [(x[head + i], y[head + j]) for i, j in self.aligned(p, q)]
        return total, pairs


def mark(node: Node, own: str) -> int:
    return hash_of(f"{node.path}|{own}")


def induce(pages: list[str]) -> dict[int, bool]:
    """Marks of the nodes with equal text in some two aligned pages, and whether they lie within an article."""
    matcher, seen = Matcher(), {}
    trees = [parse(p) for p in pages]
    shapes = [matcher.shape(t) for t in trees]
    for i, j in combinations(range(len(trees)), 2):
        for p, q in matcher.match(trees[i], trees[j], shapes[i], shapes[j])[1]:
            if (own := p.own()) and own == q.own():
                seen[mark(p, own)] = p.within
    return seen


def is_template(have: int, pages: int, inside: bool) -> bool:
    return have >= (INSIDE if inside else OUTSIDE) * (pages + 1)


def regions(root: Node) -> list[Node]:
    """The outermost article and main elements that no skipped element holds; else all."""
    found, stack = [], [root]
    while stack:
        n = stack.pop()
        if n.skip and n is not root:
            continue
        if n.tag in ("article", "main"):
            found.append(n)
            continue
        stack.extend(reversed(n.elements()))
    return found or [root]


def present(html: str | None, marks: frozenset[int]) -> list[int]:
    """Which of the marks a page has."""
    return sorted({m for n in parse(html).nodes() if (own := n.own()) and (m := mark(n, own)) in marks})


def extract(html: str | None, template: frozenset[int] | set[int] = frozenset()) -> str:
    tops = regions(parse(html))
    blocks: list[str] = []
    run: list[str] = []

    def flush() -> None:
        if said := " ".join("".join(run).split()):
            blocks.append(said)
        run.clear()

    stack: list = []
    for top in reversed(tops):
        stack += [None, top]
    first = {id(t) for t in tops}
    while stack:
        n = stack.pop()
        if n is None:
            flush()
        elif isinstance(n, str):
            run.append(n)
        else:
            if n.tag in BLOCK:
                flush()
            if n.skip and id(n) not in first:
                continue
            if n.tag in BLOCK:
                stack.append(None)
            kids = n.kids
            if template and id(n) not in first and (own := n.own()) and mark(n, own) in template:
                kids = [" " if isinstance(k, str) else k for k in kids]
            stack.extend(reversed(kids))
    flush()
    return "\n\n".join(blocks)


def host_of(url: Column) -> Column:
    return F.coalesce(F.lower(F.regexp_extract(url, r"^[a-zA-Z][a-zA-Z0-9+.\-]*://(?:[^/?#@]*@)?([^/?#:]+)", 1)), F.lit(""))


#: Sectioning elements with the class that is their first attribute.
_SECTIONS = r'(?i)<(?:main|article|section|aside|nav|header|footer|form|table|div|ul|ol)\b(?:\s+class\s*=\s*"[^"]*+")?'


def layout_of(html: Column) -> Column:
    """A name of the set of a page's sectioning elements, without the numbers in their classes; never 0."""
    found = F.array_sort(F.array_distinct(F.transform(F.regexp_extract_all(html, F.lit(_SECTIONS), 0), lambda x: F.regexp_replace(F.lower(x), "[0-9]+", ""))))
    return F.xxhash64(found).bitwiseOR(F.lit(1))


def _induce_group(pdf: pd.DataFrame) -> pd.DataFrame:
    found = induce(list(dict.fromkeys(pdf.sort_values("hash")["html"])))
    return pd.DataFrame({"host": pdf["host"].iloc[0], "layout": pdf["layout"].iloc[0], "mark": list(found), "inside": list(found.values())})


def _keyed(pages: DataFrame) -> DataFrame:
    html = F.coalesce(F.col("html"), F.lit(""))
    return pages.select(F.col("page_id").cast("long").alias("page_id"), "url", html.alias("html"), host_of(F.col("url")).alias("host"), layout_of(html).alias("layout"), F.xxhash64(html).alias("hash"))


def _small(df: DataFrame) -> DataFrame:
    return F.broadcast(df) if bytes_at(df) <= SMALL_BYTES else df


def candidates(rows: DataFrame, groups: DataFrame) -> DataFrame:
    """(host, layout, mark, inside) of the groups of two distinct pages or more; layout 0 stands for all pages of a host."""
    large = (F.length("html") > LARGE).cast("int")
    least = rows.withColumn("layout", F.explode(F.array(F.lit(0).cast("long"), F.col("layout")))).groupBy("host", "layout", F.pmod("hash", F.lit(REFERENCES)).alias("class")).agg(F.min(F.struct(large.alias("large"), "hash")).alias("x"))
    least = cut(least.join(groups.select("host", "layout"), ["host", "layout"], "left_semi").select(F.col("host").alias("r_host"), F.col("layout").alias("r_layout"), F.col("x.hash").alias("r_hash")), "wrapper-references")
    wanted = _small(cut(least.select("r_host", "r_hash").distinct(), "wrapper-wanted"))
    # Equal pages are one reference; a hot group of copies is met by the partial aggregation.
    got = rows.join(wanted, (F.col("host") == F.col("r_host")) & (F.col("hash") == F.col("r_hash"))).groupBy("host", "hash").agg(F.first("html").alias("html"))
    got = got.join(least, (F.col("host") == F.col("r_host")) & (F.col("hash") == F.col("r_hash"))).select("host", F.col("r_layout").alias("layout"), "hash", "html")
    return got.groupBy("host", "layout").applyInPandas(_induce_group, "host string, layout long, mark long, inside boolean")


def _with_marks(rows: DataFrame, marks: DataFrame) -> DataFrame:
    """rows with the marks of their host and of their layout; ``marks`` is (host, layout, marks)."""
    all_, some = (marks.filter(t).select(F.col("host").alias("m_host"), F.col("layout").alias("m_layout"), F.col("marks").alias(n)) for t, n in (("layout = 0", "m_all"), ("layout != 0", "m_some")))
    all_, some = _small(cut(all_.drop("m_layout"), "wrapper-hosts")), _small(cut(some.withColumnRenamed("m_host", "n_host"), "wrapper-layouts"))
    return rows.join(all_, F.col("host") == F.col("m_host"), "left").join(some, (F.col("host") == F.col("n_host")) & (F.col("layout") == F.col("m_layout")), "left").drop("m_host", "n_host", "m_layout")


def templates(rows: DataFrame) -> DataFrame:
    """(host, layout, marks) of the template nodes of hosts and layouts."""
    distinct = cut(rows.groupBy("host", "layout", "hash").count().groupBy("host", "layout").agg(F.count("*").alias("pages")), "wrapper-groups")
    whole = distinct.groupBy("host").agg(F.sum("pages").alias("pages"), F.count("*").alias("layouts")).filter("pages > 1")
    # A host of one layout is one group.
    several = distinct.filter("pages > 1").join(whole.filter("layouts > 1").select("host"), "host", "left_semi")
    groups = cut(several.unionByName(whole.select("host", F.lit(0).cast("long").alias("layout"), "pages")), "wrapper-sizes")
    tried = cut(candidates(rows, groups), "wrapper-candidates")
    listed = tried.groupBy("host", "layout").agg(F.collect_list("mark").alias("marks"))
    some = _with_marks(rows, listed).filter("m_all is not null or m_some is not null")
    seen = some.select("host", "layout", "hash", "html", "m_all", "m_some").mapInArrow(_present, "host string, layout long, hash long, marks array<long>")
    seen = seen.dropDuplicates(["host", "hash"]).select("host", "layout", F.explode("marks").alias("mark")).groupBy("host", "layout", "mark").agg(F.count("*").alias("have"))
    seen = cut(seen, "wrapper-seen")
    have = seen.unionByName(seen.groupBy("host", "mark").agg(F.sum("have").alias("have")).withColumn("layout", F.lit(0).cast("long")))
    share = F.when(F.col("inside"), INSIDE).otherwise(OUTSIDE)
    held = tried.join(have, ["host", "layout", "mark"]).join(groups, ["host", "layout"]).filter(F.col("have") >= share * (F.col("pages") + 1))
    return held.groupBy("host", "layout").agg(F.collect_list("mark").alias("marks"))


class _Held:
    """Sets of marks by host and layout, for a while."""

    def __init__(self):
        self.known: dict[tuple, frozenset[int]] = {}

    def get(self, host, layout, *marks) -> frozenset[int]:
        key = host.as_py(), layout.as_py()
        if key not in self.known:
            if len(self.known) > 5000:
                self.known.clear()
            self.known[key] = frozenset(x for m in marks for x in m.as_py() or ())
        return self.known[key]


def _present(batches):
    held = _Held()
    for b in batches:
        found = [present(html.as_py(), held.get(host, layout, x, y)) for host, layout, html, x, y in zip(b.column(0), b.column(1), b.column(3), b.column(4), b.column(5), strict=True)]
        yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), b.column(2), pa.array(found, pa.list_(pa.int64()))], names=["host", "layout", "hash", "marks"])


_OUT = T.StructType([T.StructField("page_id", T.LongType()), T.StructField("url", T.StringType()), T.StructField("text", T.StringType())])


def _read(batches):
    held = _Held()
    for b in batches:
        texts = [extract(html.as_py(), held.get(host, layout, x, y)) for html, host, layout, x, y in zip(*(b.column(i) for i in range(2, 7)), strict=True)]
        yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(texts, pa.string())], names=["page_id", "url", "text"])


def extracted(pages: DataFrame) -> DataFrame:
    """page_id, url and main text of every page."""
    rows = _keyed(pages)
    made = cut(templates(rows), "wrapper-templates")
    return _with_marks(rows, made).select("page_id", "url", "html", "host", "layout", "m_all", "m_some").mapInArrow(_read, _OUT)


def op9_wrapper(spark, sf_dir: str) -> DataFrame:
    return extracted(spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url", "html")).withColumn("n_chars", F.length("text").cast("long"))
