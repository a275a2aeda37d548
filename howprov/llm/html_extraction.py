"""HTML extraction with site template removal.

Pages are tokenised once into nested elements. Every element subtree that can be a template gets a 64-bit hash of its tags, classes and text;
Spark counts the hashes per host, and subtrees that recur on many of a host's different pages (equal html counts once) and on a share of
them are deleted from those pages, whatever their markup. Menus, headers, footers, sidebars, notices, adverts, forms, scripts, styles and reader comments go by their tags, roles and class names. Of the
rest, the article or main landmark is the text, or the body where a page has none. A landmark inside an element that goes by its name only, such as
a layout wrapper with a sidebar word in its class, is the text of a page without other landmarks; an article in a list of comments or related pages, only where the body has no text either.

What lies inside a landmark or contains one is never a template: passages, lists and tables that articles of a site share are content. Null html is empty. Each row gives one row;
rows with the same page_id are pages of their own. A page with a null or odd url is a host of its own, so it has no templates. Broken markup never raises: unclosed
elements end with their parent, an unclosed script or comment runs to the end.
"""

from __future__ import annotations

import html as entities
import re
from collections.abc import Iterator

import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import cut, table

#: Element names of HTML.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title noscript iframe xmp noembed noframes".split())
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark q ruby rt rp s samp small span strike strong sub sup time tt u var wbr img".split())
GONE = frozenset("nav aside footer form script style noscript template iframe svg math canvas object button select textarea input dialog head title menu xmp noembed noframes audio video map".split())
LANDMARK = frozenset(("article", "main"))
CLOSES_P = frozenset("address article aside blockquote div dl fieldset footer form h1 h2 h3 h4 h5 h6 header hr main nav ol p pre section table ul".split())
#: Words in class, id and role that name what isn't the article.
BOILERPLATE = frozenset(
    "nav navbar navigation menu breadcrumb breadcrumbs sidebar side-bar aside footer masthead site-header page-header topbar toolbar cookie cookies consent gdpr notice notices banner alert popup modal overlay "
    "ad ads advert adverts advertisement advertising sponsor sponsored promo promotion comment comments reader-comments disqus respond replies reply share sharing social related recommended newsletter subscribe signup login search pagination pager "
    "widget widgets skip-link complementary contentinfo dialog alertdialog toc-nav form paywall".split()
)
#: Those of them that name lists of comments or of other articles.
LISTS = frozenset("comment comments reader-comments disqus respond replies reply related recommended sponsor sponsored promo promotion".split())
#: Why an element isn't the article: its name, the name of a list, or its tag or being hidden.
NAMED, LISTED, NEVER = 1, 2, 3
HEADER_WORDS = frozenset(("header", "head", "top"))
TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)>|<[!?/][^>]*>", re.S)
ATTR = re.compile(r"(?:^|\s)(class|id|role|style|hidden|aria-hidden)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?(?=[\s/]|$)", re.I)
#: A subtree outside landmarks is a template from so many different pages of its host and this share of them on.
MANY_PAGES, PAGE_SHARE = 5, 0.2


class _Frame:
    __slots__ = ("tag", "gone", "inside", "start", "digest", "eligible", "landmark")

    def __init__(self, tag: str, gone: int, inside: bool, start: int, seed: bytes, eligible: bool, landmark: int):
        self.tag, self.gone, self.inside, self.start, self.eligible, self.landmark = tag, gone, inside, start, eligible, landmark
        self.digest = xxhash.xxh3_64(seed)


def _named_boilerplate(tag: str, attrs: str, inside: bool) -> tuple[int, str]:
    """What says that this isn't the article (0: nothing), and the class text."""
    gone, names = NEVER if tag in GONE or (tag == "header" and not inside) else 0, ""
    if attrs:
        for name, a, b, c in ATTR.findall(attrs):
            name, value = name.lower(), (a or b or c).lower()
            if name == "hidden" or name == "aria-hidden" and value == "true" or name == "style" and "display:none" in value.replace(" ", ""):
                gone = NEVER
            elif name in ("class", "id", "role"):
                names += " " + value
                for word in value.replace("_", "-").split():
                    if tag not in ("body", "html") and (word in BOILERPLATE or word.split("-")[0] in BOILERPLATE and tag not in LANDMARK or not inside and word in HEADER_WORDS and tag == "div"):
                        gone = max(gone, LISTED if word in LISTS or word.split("-")[0] in LISTS else NAMED)
    return gone, names


def parse(page: str | None, drop: frozenset[int] = frozenset()) -> tuple[str, list[int]]:
    """The main text, and the hashes of the subtrees that could be templates. ``drop``: hashes to delete."""
    if not page:
        return "", []
    out: list[str] = []  # text and spaces of the body; landmark texts are slices of it
    found: list[int] = []
    landmarks: list[tuple[int, int]] = []
    spare: tuple[list[str], list[str]] = ([], [])  # texts of landmarks in elements that go by their name, last those in lists
    stack = [_Frame("", 0, False, 0, b"", False, 0)]

    def close() -> None:
        f = stack.pop()
        code = f.digest.intdigest() - (1 << 63)
        stack[-1].digest.update(b"%d" % code)
        if f.eligible and not f.gone and len(out) > f.start and not (landmarks and landmarks[-1][0] >= f.start):
            if code in drop:
                del out[f.start :]
            elif any(x != " " for x in out[f.start : f.start + 3]) or "".join(out[f.start :]).strip():
                found.append(code)
        if f.landmark and not f.gone and "".join(out[f.start :]).strip():
            if f.landmark == 1:
                landmarks.append((f.start, len(out)))
            else:
                spare[f.landmark - 2].append("".join(out[f.start :]))
                del out[f.start :]
        if f.tag not in INLINE:
            out.append(" ")

    def text(raw: str) -> None:
        top = stack[-1]
        if raw and not top.gone:
            out.append(entities.unescape(raw) if "&" in raw else raw)
            top.digest.update(raw.strip().encode("utf-8", "replace"))

    at, end = 0, len(page)
    while at < end:
        m = TOKEN.search(page, at)
        if not m:
            text(page[at:])
            break
        if m.start() > at:
            text(page[at : m.start()])
        at = m.end()
        tag = m[2]
        if not tag:
            continue
        tag = tag.lower()
        if m[1]:
            for i in range(len(stack) - 1, 0, -1):
                if stack[i].tag == tag:
                    while len(stack) > i:
                        close()
                    break
                if stack[i].tag in LANDMARK and tag in INLINE:
                    break
            continue
        if tag in RAW:
            stop = re.compile(f"</{tag}[\\s/>]", re.I).search(page, at)
            at = stop.start() if stop else end
            close_at = page.find(">", at)
            at = end if not stop or close_at < 0 else close_at + 1
            continue
        if tag in CLOSES_P:
            for i in range(len(stack) - 1, 0, -1):
                if stack[i].tag == "p":
                    while len(stack) > i:
                        close()
                    break
                if stack[i].tag not in INLINE:
                    break
        elif tag in ("li", "dd", "dt", "td", "th", "tr", "option"):
            if stack[-1].tag == tag:
                close()
        top = stack[-1]
        if tag in VOID:
            if tag not in INLINE and not top.gone:
                out.append(" ")
            continue
        inside = top.inside
        gone, names = (NEVER, "") if top.gone == NEVER else _named_boilerplate(tag, m[3], inside)
        mark = 0
        if tag in LANDMARK and not inside and not gone:
            mark = 1 if not top.gone else 3 if top.gone == LISTED and tag != "main" else 2
        elif top.gone:
            gone, names = max(gone, top.gone), ""
        eligible = not (gone or inside or tag in INLINE or tag in LANDMARK or tag in ("html", "body"))
        if tag not in INLINE:
            out.append(" ")
        if not m[3].endswith("/") or tag not in ("svg", "path"):
            stack.append(_Frame(tag, gone, inside or mark > 0, len(out), f"{tag}{names}".encode("utf-8", "replace"), eligible, mark))
    while len(stack) > 1:
        close()
    if landmarks:
        texts = ["".join(out[a:b]) for a, b in landmarks]
    else:
        body = "".join(out)
        texts = spare[0] or ([body] if body.strip() else spare[1])
    return " ".join(" ".join(t.split()) for t in texts).strip(), found


def host_of(url: Column) -> Column:
    return F.lower(F.regexp_extract(F.coalesce(url, F.lit("")), r"^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]*)", 1))


def _subtrees(pages: DataFrame) -> DataFrame:
    """page_id, k (hash of html and url), same (hash of the html), host, code: each subtree hash once per page."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            codes = [list(set(parse(page)[1])) for page in batch.column(4).to_pylist()]
            yield pa.RecordBatch.from_arrays([*batch.columns[:4], pa.array(codes, pa.list_(pa.int64()))], names=["page_id", "k", "same", "host", "codes"])

    rows = pages.select("page_id", "k", "same", "host", "html").mapInArrow(run, "page_id long, k long, same long, host string, codes array<long>")
    return rows.select("page_id", "k", "same", "host", F.explode("codes").alias("code"))


def extract(pages: DataFrame, many: int = MANY_PAGES, share: float = PAGE_SHARE) -> DataFrame:
    """pages: page_id, url, html. Returns page_id, url, text, n_chars and n_templates (subtree hashes deleted as templates)."""
    html, url = F.coalesce("html", F.lit("")), F.coalesce("url", F.lit(""))
    keyed = pages.select(F.col("page_id").cast("long").alias("page_id"), "url", "html", F.xxhash64(html, url).alias("k"), F.xxhash64(html).alias("same"), host_of(F.col("url")).alias("host"))
    found = cut(_subtrees(keyed.where("host <> ''")), "subtrees")
    hosts = keyed.groupBy("host").agg(F.count_distinct("same").alias("pages"))
    counts = found.groupBy("host", "code").agg(F.count_distinct("same").alias("n")).where(F.col("n") >= many)
    templates = cut(counts.join(hosts, "host").where(F.col("n") >= share * F.col("pages")).select("host", "code"), "templates")
    drops = found.join(templates, ["host", "code"]).groupBy("page_id", "k").agg(F.collect_set("code").alias("drops")).select(F.col("page_id").alias("_p"), F.col("k").alias("_k"), "drops")
    met = keyed.join(drops, F.col("page_id").eqNullSafe(F.col("_p")) & (F.col("k") == F.col("_k")), "left")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts, n = [], []
            for page, gone in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True):
                texts.append(parse(page, frozenset(gone or ()))[0])
                n.append(len(gone or ()))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64()), pa.array(n, pa.int64())], names=["page_id", "url", "text", "n_chars", "n_templates"])

    return met.select("page_id", "url", "html", "drops").mapInArrow(run, "page_id long, url string, text string, n_chars long, n_templates long")


def op6_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract(table(spark, sf_dir, "pages"))
