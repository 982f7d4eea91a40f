"""Main text of web pages by equivalence classes of template tokens.

1. Tokens.  A page is a sequence of tokens: opening tags, told apart by their path and class names, and blocks of text.
2. Occurrence vectors.  For each host and token, Spark folds the counts on all distinct pages of the host into an
   order-free digest.  Tokens with equal digests have equal occurrence vectors: an equivalence class.
3. Template.  The class of the body (once on every page) is the root; classes whose tokens all lie below one
   token of another class nest in it and are valid.  Texts on three quarters of a host's distinct pages, and two at
   least, are shared; all others are page-specific.  One rule holds for hosts of every size from two pages up.
4. Slots.  The content slot is the valid tag that the page-specific text lies in: article or main parts if they hold
   most of it, or else the innermost container with most of it.  Shared texts in it go, and so do nested menus and the
   like.  Elements whose class, id or role names adverts, comments and so on go unless they hold most of the slot's text.

Defined cases: null or empty html gives an empty text; a null url or one without a host is a host of its own
("") and works alike; damaged pages (missing end tags, tags inside scripts) are read leniently; elements nested deeper than ``DEEPEST`` blocks are no
tokens of their own, their text counts for the block above, and time stays linear in the length of the page; pages that lack
their host's content slot fall back to their own article, main part or body; repeated rows give repeated results;
an empty table gives an empty result; other columns are not read.
"""

from __future__ import annotations

import html as entities
import re
from collections import Counter
from collections.abc import Callable
from itertools import groupby

import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from keyless.workspace import small_batches, written

TAG = re.compile(r"<!--.*?(?:-->|\Z)|<(/?)([a-zA-Z][^\s/>]*+)((?:\"[^\"]*+\"|'[^']*+'|[^'\">])*+)>|<[!?][^>]*+>", re.S)
NAMES = re.compile(r"\b(?:class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))", re.I)
#: Elements by their meaning in HTML, and words that name parts around an article.
SKIPPED = frozenset("script style noscript template svg iframe object textarea select option head title".split())
VOID = frozenset("area base br col embed hr img input link meta source track wbr".split())
INLINE = frozenset("a abbr b bdi bdo big cite code data del dfn em font i ins kbd label mark q s samp small span strong sub sup time tt u var br wbr img".split())
AROUND = frozenset("nav footer aside menu button dialog".split())
AROUND_WORDS = frozenset("ad ads advert adverts advertisement advertising sponsor sponsored promo promotion cookie cookies consent gdpr notice notices banner popup modal overlay comment comments disqus reply replies respond sidebar widget menu nav navbar navigation breadcrumb breadcrumbs share sharing social related recommended recommendations newsletter subscribe subscription pagination pager login signup search masthead footer complementary contentinfo".split())
CLOSES_P = frozenset("address article aside blockquote div dl fieldset figure footer form h1 h2 h3 h4 h5 h6 header hr main nav ol p pre section table ul".split())
CONTENT = ("article", "main")
#: Elements that hold a text's own parts and are never a slot themselves.
PARTS = frozenset("p h1 h2 h3 h4 h5 h6 ul ol li dl dt dd blockquote pre figure figcaption address table thead tbody tr header hr".split())
#: Shares of a host's distinct pages that make a tag structure and a text shared, and of its slots' text that make its pages alike.
MOST, SHARED, ALIKE, SLOT = 0.5, 0.75, 0.8, 0.6
DEEPEST = 200
RAW = {t: re.compile(rf"</{t}\b[^>]*>", re.I) for t in ("script", "style", "textarea", "title", "noscript", "template", "iframe")}


def names_of(attributes: str) -> list[str]:
    return [w for m in NAMES.finditer(attributes) for w in re.split(r"[\s]+", (m[1] or m[2] or m[3] or "").lower()) if w]


def is_named(tag: str, names: list[str]) -> bool:
    """Whether tag or names hint at surroundings; what the element holds decides."""
    return tag == "form" or any(part in AROUND_WORDS for name in names for part in re.split(r"[-_]+", name))


class Page:
    """Structural tokens in order, text nodes ``(path index, in a link, skipped, block, text, named)`` and, of elements named like surroundings, the one above."""

    __slots__ = ("paths", "above", "nodes", "named")

    def __init__(self, source: str):
        self.paths: list[str] = []
        self.above: list[int] = []
        self.nodes: list[tuple] = []
        self.named: list[int] = []
        stack: list[tuple] = []  # tag, path index, skipped, in a link, named
        open_: Counter[str] = Counter()
        depths: list[int] = []
        at, block = 0, 0
        index, skipped, link, named = -1, False, False, -1
        while at < len(source):
            found = TAG.search(source, at)
            end = found.start() if found else len(source)
            if end > at:
                self.nodes.append((index, link, skipped, block, source[at:end], named))
            if not found:
                break
            at = found.end()
            tag = (found[2] or "").lower()
            if not tag:
                continue
            if tag not in INLINE:
                block += 1
            elif tag == "br":
                self.nodes.append((index, link, skipped, block, " ", named))
            if found[1]:
                while open_[tag] > 0:  # an end tag that opens nowhere closes nothing
                    top = stack.pop()[0]
                    open_[top] -= 1
                    if top == tag:
                        break
            elif tag in RAW:
                closing = RAW[tag].search(source, at)
                at = closing.end() if closing else len(source)
                continue
            elif tag not in VOID and not found[3].endswith("/"):
                self._implied_ends(stack, open_, tag)
                names = names_of(found[3]) if found[3] else []
                above = stack[-1] if stack else ("", -1, False, False, -1)
                mine = above[1]
                if tag not in INLINE and (above[1] < 0 or depths[above[1]] < DEEPEST):
                    mark = ".".join([tag, *sorted({n for n in names if not re.search("[0-9./]", n)})])
                    self.paths.append(f"{self.paths[above[1]] if above[1] >= 0 else ''}/{mark}")
                    self.above.append(above[1])
                    depths.append(depths[above[1]] + 1 if above[1] >= 0 else 1)
                    mine = len(self.paths) - 1
                inner = above[4]
                if is_named(tag, names):
                    self.named.append(inner)
                    inner = len(self.named) - 1
                open_[tag] += 1
                stack.append((tag, mine, above[2] or tag in AROUND or tag in SKIPPED, above[3] or tag == "a", inner))
            _, index, skipped, link, named = stack[-1] if stack else ("", -1, False, False, -1)

    @staticmethod
    def _implied_ends(stack: list[tuple], open_: Counter[str], tag: str) -> None:
        closes = "p" if tag in CLOSES_P else tag if tag in ("li", "tr", "td", "th", "dt", "dd", "option") else None
        if closes and open_[closes] > 0:
            for depth in range(len(stack) - 1, -1, -1):
                if stack[depth][0] == closes:
                    open_.subtract(s[0] for s in stack[depth:])
                    del stack[depth:]
                    return
                if stack[depth][0] in ("article", "section", "div", "td", "table", "ul", "ol", "nav", "body"):
                    return


def text_token(path: str, text: str) -> str:
    return xxhash.xxh3_128_hexdigest(f"{path} {text}".encode("utf-8", "replace"))


def clean(text: str) -> str:
    return " ".join((entities.unescape(text) if "&" in text else text).split())


def host_of(url: Column) -> Column:
    return F.coalesce(F.lower(F.regexp_extract(url, r"^(?:[A-Za-z][A-Za-z0-9+.-]*:)?//(?:[^/?#@]*@)?([^/?#:]*)", 1)), F.lit(""))


def blocks_of(page: Page) -> list[tuple]:
    """``path index, text, characters outside links, nodes`` of every block of text that is not skipped."""
    out: list[tuple] = []
    for (index, _), nodes in groupby((n for n in page.nodes if not n[2]), key=lambda n: (n[0], n[3])):
        held = list(nodes)
        if text := clean("".join(n[4] for n in held)):
            out.append((index, text, sum(len(clean(n[4])) for n in held if not n[1]), held))
    return out


def vectors(pages: DataFrame) -> DataFrame:
    """``host, path, text, pages, hits, digest, chars``: one row a host and token, from all its distinct pages; ``text`` is null for tags.

    Pages without any text or tag are left out.  Tokens of pages that repeat keep the page's mark until repeats are
    dropped; all others are folded at once.
    """
    rows = pages.select("host", F.coalesce("html", F.lit("")).alias("html")).withColumn("mark", F.md5("html"))
    copied = written(rows.groupBy("host", "mark").count().filter("count > 1").select(F.col("host").alias("c_host"), F.col("mark").alias("copied")), "copied")
    rows = rows.join(copied, (F.col("host") == F.col("c_host")) & (F.col("mark") == F.col("copied")), "left").select("host", "html", "copied")

    def scan(batches):
        for batch in batches:
            held: dict[tuple, list] = {}
            for host, source, copied_ in zip(*(batch.column(i).to_pylist() for i in range(3)), strict=True):
                page = Page(source)
                if not page.paths and not page.nodes:
                    continue
                mark = xxhash.xxh64_intdigest(source.encode("utf-8", "replace"))
                counts: dict[tuple, list] = {("/", None): [1, 0]}
                for path in page.paths:
                    counts.setdefault((path, None), [0, 0])[0] += 1
                for index, text, chars, _ in blocks_of(page):
                    path = page.paths[index] if index >= 0 else ""
                    row = counts.setdefault((path, text_token(path, text)), [0, 0])
                    row[0] += 1
                    row[1] += chars
                for (path, text), (n, chars) in counts.items():
                    row = held.setdefault((host, path, text, copied_), [0, 0, 0, 0])
                    if copied_ is None or not row[0]:
                        row[0] += 1
                        row[1] += n
                        row[2] ^= xxhash.xxh64_intdigest(n.to_bytes(8, "little"), seed=mark)
                        row[3] += chars
            keys, rows_ = list(held), list(held.values())
            yield pa.RecordBatch.from_arrays(
                [*(pa.array([k[i] for k in keys], pa.string()) for i in range(4)), *(pa.array([(r[i] - (1 << 64) if i == 2 and r[i] >> 63 else r[i]) for r in rows_], pa.int64()) for i in range(4))],
                ["host", "path", "text", "copied", "pages", "hits", "digest", "chars"],
            )

    found = rows.mapInArrow(scan, "host string, path string, text string, copied string, pages long, hits long, digest long, chars long")
    total = {"pages": F.sum, "hits": F.sum, "digest": F.bit_xor, "chars": F.sum}
    once = found.groupBy("host", "path", "text", "copied").agg(*[F.when(F.col("copied").isNull(), f(c)).otherwise(F.max(c)).alias(c) for c, f in total.items()])
    return once.groupBy("host", "path", "text").agg(*[f(c).alias(c) for c, f in total.items()])


def judged(counted: DataFrame) -> DataFrame:
    """``host, path, pages, hits, digest, varying, same, texts, all_pages`` of the tags on most pages of a host: characters
    below them that are page-specific, characters that are shared, and the shared texts that stand in the tag itself.

    A text is shared that stands on ``SHARED`` of the host's distinct pages and on two at least.
    """
    sizes = counted.filter("path = '/' AND text IS NULL").select(F.col("host").alias("of"), F.col("pages").alias("all_pages"))
    rows = counted.join(sizes, F.col("host") == F.col("of")).drop("of")
    is_text, shared = F.col("text").isNotNull(), F.col("pages") >= F.greatest(F.lit(2), F.ceil(F.col("all_pages") * SHARED))
    texts = rows.filter(is_text).groupBy("host", "path").agg(F.sum(F.when(~shared, F.col("chars")).otherwise(0)).alias("varying"), F.sum(F.when(shared, F.col("chars")).otherwise(0)).alias("same"), F.sort_array(F.collect_list(F.when(shared, F.col("text")))).alias("texts"))
    texts = written(texts, "texts")
    parts = F.split(F.col("path"), "/")
    above = texts.select("host", F.explode(F.transform(F.sequence(F.lit(1), F.size(parts)), lambda n: F.when(n == 1, "/").otherwise(F.array_join(F.slice(parts, 1, n), "/")))).alias("path"), "varying", "same")
    above = above.groupBy("host", "path").agg(F.sum("varying").alias("varying"), F.sum("same").alias("same"))
    tags = rows.filter(~is_text & (F.col("pages") >= F.col("all_pages") * MOST)).drop("text", "chars")
    root = texts.groupBy("host").agg(F.flatten(F.collect_list("texts")).alias("texts")).withColumn("path", F.lit("/"))
    return tags.join(above, ["host", "path"], "left").join(root, ["host", "path"], "left").fillna(0, ["varying", "same"])


def template(frame: pd.DataFrame) -> pd.DataFrame:
    """Rows of ``judged`` of one host to its content slots and the texts that are template.

    A slot is chosen from the tags of valid classes by the page-specific text below it: article or main parts that hold
    most of it, or else the innermost container that stands once on a page and holds ``SLOT`` of it.  Tags named like
    surroundings count only where they hold most of that text.
    """
    host, pages = frame["host"].iloc[0], int(frame["all_pages"].iloc[0])
    root = frame[frame["path"] == "/"].iloc[0]
    structure = frame[frame["path"] != "/"]
    slots: list[str] = []
    classes = {d: sorted(g["path"]) for d, g in structure.groupby("digest")}
    longest = sorted(structure["path"], key=len, reverse=True)
    valid = set()
    for d, paths in classes.items():
        above = {next((p for p in longest if t.startswith(p + "/") and p not in paths), "") for t in paths}
        if len(above) == 1 or d == root["digest"]:  # a valid class lies in one slot of another
            valid.update(paths)
    weights = dict(zip(structure["path"], structure["varying"].astype(int), strict=True))
    whole = int(root["varying"])
    last = lambda path: path.rsplit("/", 1)[-1].split(".")
    around = _outermost([t for t, n in weights.items() if is_named(last(t)[0], last(t)[1:]) and 2 * n <= whole])
    inside = lambda t: any(t == a or t.startswith(a + "/") for a in around)
    left = {t: n - sum(weights[a] for a in around if a.startswith(t + "/")) for t, n in weights.items() if t in valid and not inside(t)}
    whole -= sum(weights[a] for a in around)
    if pages >= 2 and whole > 0:
        slots = _outermost([t for t in left if last(t)[0] in CONTENT])
        if sum(left[t] for t in slots) < MOST * whole:
            once = set(structure.loc[structure["hits"] == structure["pages"], "path"])
            large = [t for t, n in left.items() if n >= SLOT * whole and t in once and last(t)[0] not in PARTS and t.count("/") > 2]
            slots = [max(large, key=lambda t: (t.count("/"), t))] if large else []
    of = structure[structure["path"].isin(slots)] if slots else frame[frame["path"] == "/"]
    same, varying = int(of["same"].sum()), int(of["varying"].sum())
    texts = list(root["texts"]) if root["texts"] is not None and same < ALIKE * (same + varying) else []
    return pd.DataFrame([{"host": host, "slots": slots, "texts": texts}])


def _outermost(paths: list[str]) -> list[str]:
    return [t for t in paths if not any(t.startswith(o + "/") for o in paths)]


def extract(source: str, slots: frozenset, texts: frozenset) -> str:
    page = Page(source)
    inside = _below(page, lambda path: path in slots)
    if not any(inside):
        inside = _own_slots(page)
    blocks = [b for b in blocks_of(page) if b[0] >= 0 and inside[b[0]]]
    own = [b for b in blocks if text_token(page.paths[b[0]], b[1]) not in texts] if texts else blocks
    # neither shared texts nor names may take all that a page has
    return _told(page, own, True) or _told(page, blocks, True) or _told(page, own, False) or _told(page, blocks, False)


def _told(page: Page, blocks: list[tuple], by_names: bool) -> str:
    """Text of blocks; elements named like surroundings go if they hold at most half of it."""
    dropped: set[int] = set()
    if by_names and page.named:
        held, whole = [0] * len(page.named), 0
        for _, _, _, nodes in blocks:
            for _, link, _, _, text, named in nodes:
                if not link and (n := len(clean(text))):
                    whole += n
                    if named >= 0:
                        held[named] += n
        for e in range(len(held) - 1, -1, -1):  # those above come first in the list
            if page.named[e] >= 0:
                held[page.named[e]] += held[e]
        for e, above in enumerate(page.named):
            if 2 * held[e] <= whole or above in dropped:
                dropped.add(e)
    texts = (clean("".join(n[4] for n in nodes if n[5] not in dropped)) for _, _, _, nodes in blocks)
    return "\n".join(t for t in texts if t)


def _below(page: Page, chosen: Callable[[str], bool]) -> list[bool]:
    """Which tokens are chosen or lie below a chosen one; parents come before their children."""
    out: list[bool] = []
    for path, above in zip(page.paths, page.above, strict=True):
        out.append(above >= 0 and out[above] or chosen(path))
    return out


def _own_slots(page: Page) -> list[bool]:
    for tag in (*CONTENT, "body"):
        found = _below(page, lambda path: path.rsplit("/", 1)[-1].split(".")[0] == tag)  # noqa: B023
        if any(found):
            return found
    return [True] * len(page.paths)


def main_text(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """Rows ``page_id, url, text``, one a row of the input."""
    small_batches(pages.sparkSession)
    rows = pages.select(F.col(f"`{id_col}`").alias("page_id"), F.col(f"`{url_col}`").cast("string").alias("url"), F.col(f"`{html_col}`").cast("string").alias("html")).withColumn("host", host_of(F.col("url")))
    few = judged(written(vectors(rows.select("host", "html")), "vectors"))
    made = written(few.groupBy("host").applyInPandas(template, "host string, slots array<string>, texts array<string>"), "templates")
    joined = rows.join(made.select(F.col("host").alias("of"), "slots", "texts"), F.col("host") == F.col("of"), "left").select("page_id", "url", "html", "slots", "texts")

    def pull(batches):
        for batch in batches:
            texts = [extract(source or "", frozenset(s or ()), frozenset(t or ())) for source, s, t in zip(*(batch.column(i).to_pylist() for i in (2, 3, 4)), strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string())], ["page_id", "url", "text"])

    return joined.mapInArrow(pull, f"page_id {pages.schema[id_col].dataType.simpleString()}, url string, text string")


def op6_equivalence_classes(spark, sf_dir: str) -> DataFrame:
    found = main_text(spark.read.parquet(f"{sf_dir}/pages.parquet"))
    return found.withColumn("n_chars", F.length("text").cast("long"))
