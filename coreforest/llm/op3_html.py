"""Main text of web pages by equivalence-class template deduction.

Tokens are a page's elements and its pieces of text, told apart by role: the chain of tag names with a normalised class or
id, folded into a key, and for text its words too.  For every host and token the occurrence vector over the host's pages is
folded into a mergeable fingerprint, with the pages it occurs on, its total count, the text below it and whether that
varies.  Tokens of one host with equal vectors form an equivalence class; classes that occur on enough pages are valid and
nest by their roles into the host's template.

* Slot.  Of the elements in the class of the page itself (once on every page), the deepest container that holds
  SLOT_SHARE of the host's text, and whose text varies, is the slot; an article or main element of that class around it takes
  its place.  Names play no part in this.  Only where that ends at the body, or a host has one page, is the slot the
  element that is called an article, main or content.
* Template text.  A piece of text in a class of at least TEXT_SHARE of TEXT_PAGES or more pages is the template's, and is left
  out inside the slot too, whatever its element is called; so no page loses more than half of its slot.
* What a reader would not call the article though it varies, such as comments, adverts, menus and forms, cannot be told by
  occurrence; inside the slot such elements are left out by tag, class name or ARIA role.  Names above the slot do not count.

Only aggregates per (host, token) are shuffled, pre-added in each task; a hot host therefore has as many rows as tokens,
and only valid ones, at most as many as a page has, reach the one task that nests them.  Templates, one row a host, meet
the pages in a join whose strategy Spark chooses by their size.

Text: character references decoded, white space collapsed, blocks in page order joined by one space.  A null or empty
html, or a page without content, gives the empty text; a null url belongs to a host of its own; a page that lacks its
host's slot falls back on its own article, main or body.  Repeated rows get equal answers.  Further columns are not read.
"""

from __future__ import annotations

import html as entities
import re
import zlib
from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StringType, StructField, StructType

from coreforest.llm.shared import stored

#: Element names (fixed values): never content; without an end tag; inside a line of text.
DROPPED = frozenset("nav aside footer form button select textarea dialog menu iframe object canvas svg math head noscript template audio video datalist".split())
RAW = "script|style|noscript|template|svg|math|iframe|textarea|title"
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark q rp rt ruby s samp small span strike strong sub sup time tt u var wbr".split())
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6 hgroup".split())
#: Words in class or id, and ARIA roles, that mark what is not the article (fixed values).
MARKS = frozenset(
    "nav navbar navigation menu menubar sidebar footer ad ads adv advert adverts advertisement advertising sponsor sponsored promo promotion banner cookie cookies consent gdpr notice notices alert "
    "newsletter subscribe subscription share sharing social comment comments commentlist reply replies respond disqus discussion related recommended breadcrumb breadcrumbs pagination pager popup modal overlay login signup search widget toolbar skip".split()
)
ROLES = frozenset("navigation banner contentinfo complementary search dialog alert alertdialog menu menubar toolbar form".split())
CONTENT = frozenset("content article post entry story main body text".split())
#: Elements that hold lines of one block: never a slot (fixed values).
LINES = frozenset("p pre blockquote li dt dd td th tr ul ol dl table tbody figure figcaption caption address summary details".split())
LEAST_SHARE = 0.5
SLOT_SHARE = 0.75
TEXT_SHARE, TEXT_PAGES = 0.9, 5

TOKEN = re.compile(rf"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?\]\]>|<({RAW})\b(?:[^>\"']|\"[^\"]*\"|'[^']*')*+>.*?(?:</\1\s*>|\Z)|<(/?)([a-zA-Z][^\s>/]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*+)>|<[/!?a-zA-Z][^>]*>", re.S | re.I)
ATTRIBUTE = re.compile(r"""\b(class|id|role|hidden|aria-hidden)\b(?:\s*=\s*("[^"]*"|'[^']*'|[^\s"'>]+))?""", re.I)
WORD = re.compile(r"[a-z]+")
DIGITS = re.compile(r"[0-9]+")


class Page:
    """Elements of a page: parent, key of the role, name, tag, whether left out by itself, and text runs with their elements in order."""

    def __init__(self, html: str):
        self.parent, self.key, self.name, self.tag, self.drop, self.title = [-1], [0], [""], [""], [False], [False]
        self.runs: list[tuple[int, str]] = []  # (element, text); element -1 is a block break
        stack, at = [0], 0
        for m in TOKEN.finditer(html):
            if m.start() > at:
                self.runs.append((stack[-1], html[at : m.start()]))
            at = m.end()
            name = m.group(3)
            if name is None:
                if m.group(1) and m.group(1).lower() not in INLINE:
                    self.runs.append((-1, ""))
                continue
            name = name.lower()
            if name not in INLINE:
                self.runs.append((-1, ""))
            if m.group(2):
                for k in range(len(stack) - 1, 0, -1):
                    if self.tag[stack[k]] == name:
                        del stack[k:]
                        break
                continue
            if name in VOID:
                continue
            if name not in INLINE:  # a block ends an open paragraph
                for k in range(len(stack) - 1, 0, -1):
                    if self.tag[stack[k]] == "p":
                        del stack[k:]
                        break
                    if self.tag[stack[k]] not in INLINE:
                        break
            role, dropped = self._role(name, m.group(4))
            top = stack[-1]
            self.parent.append(top)
            self.key.append(token(self.key[top], role))
            self.name.append(role)
            self.tag.append(name)
            self.drop.append(dropped or name in DROPPED or name == "header")
            self.title.append(name in HEADINGS and self.tag[top] == "header" and self._inside(top))
            if not m.group(0).endswith("/>"):
                stack.append(len(self.parent) - 1)
        if at < len(html):
            self.runs.append((stack[-1], html[at:]))

    def _inside(self, k: int) -> bool:
        """Whether an element lies in an article or main element, with nothing left out between them."""
        k = self.parent[k]
        while k > 0 and not self.drop[k]:
            if self.tag[k] in ("article", "main"):
                return True
            k = self.parent[k]
        return False

    @staticmethod
    def _role(name: str, attributes: str) -> tuple[str, bool]:
        if not attributes or attributes == "/":
            return name, False
        mark, dropped = "", False
        for a, value in ATTRIBUTE.findall(attributes):
            a, value = a.lower(), value.strip("\"'").lower()
            if a == "role":
                dropped |= value in ROLES
                mark = mark or ("#main" if value == "main" else "")
            elif a == "hidden":
                dropped = True
            elif a == "aria-hidden":
                dropped |= value == "true"
            elif name not in ("html", "body", "article", "main"):
                words = WORD.findall(value)
                dropped |= not MARKS.isdisjoint(words)
                mark = mark or "." + DIGITS.sub("#", value.split()[0] if value.split() else "")
            elif a == "class" or a == "id":
                words = WORD.findall(value)
                dropped |= name == "article" and not {"comment", "comments", "reply", "ad", "advert", "related"}.isdisjoint(words)
                mark = mark or ("" if name in ("html", "body") else "." + DIGITS.sub("#", value.split()[0] if value.split() else ""))
        return name + mark, dropped

    def weights(self) -> tuple[list[int], list[int]]:
        """Characters of text below each element, and a checksum of them."""
        size, check = [0] * len(self.parent), [0] * len(self.parent)
        for k, text in self.runs:
            if k >= 0 and (text := text.strip()):
                size[k] += len(text)
                check[k] ^= zlib.crc32(text.encode())
        for k in range(len(size) - 1, 0, -1):
            size[self.parent[k]] += size[k]
            check[self.parent[k]] = (check[self.parent[k]] * 31 + check[k]) & 0xFFFFFFFF
        return size, check

    def kept(self, roots: set[int]) -> list[bool]:
        """Which elements are kept: those below `roots`, but for what is left out by itself there."""
        inside = [0 in roots] * len(self.parent)
        for k in range(1, len(inside)):
            up = self.parent[k]
            inside[k] = k in roots or (inside[up] and not self.drop[k]) or (self.title[k] and inside[self.parent[up]])
        return inside

    def text(self, slot: int | None, template: frozenset[int] = frozenset()) -> str:
        """The kept text below the elements of role `slot`, else below the page's own content element, without the template's."""
        roots = {k for k, key in enumerate(self.key) if key == slot} if slot is not None else set()
        free = self.kept({0}) if not roots else []
        for tag in ("article", "main"):
            roots = roots or {k for k, t in enumerate(self.tag) if t == tag and free[k]}
        inside = self.kept(roots or {0})
        runs = [(k, text) for k, text in self.runs if k < 0 or inside[k]]
        if template:
            every = [(k, len(text)) for k, text in runs if k >= 0]
            known = [k >= 0 and token(self.key[k], text.strip()) in template for k, text in runs]
            if 2 * sum(len(text) for (k, text), gone in zip(runs, known, strict=True) if gone) <= sum(n for _, n in every):
                runs = [run for run, gone in zip(runs, known, strict=True) if not gone]
        return " ".join("".join(" " if k < 0 else entities.unescape(text) if "&" in text else text for k, text in runs).split())


def token(above: int, name: str) -> int:
    """The key of an element or text with a name below a key: 63 bits, so that a chain costs no more than a link."""
    raw = name.encode("utf-8", "surrogatepass")
    return (zlib.crc32(raw, above & 0xFFFFFFFF) | zlib.adler32(raw, zlib.crc32(raw[::-1], above >> 32)) << 32) & (1 << 63) - 1


def host_of(url: str) -> Column:
    """The host in column `url`, the same for all that meets by it; empty without one."""
    return F.lower(F.regexp_extract(F.coalesce(url, F.lit("")), r"^[a-zA-Z][a-zA-Z0-9+.-]*://(?:[^/?#]*@)?([^/?#]*)", 1))


STATS = "host string, key long, above long, name string, depth int, fingerprint long, pages long, total long, size long, least long, most long, kept boolean"
TEXT = "#text"


def token_statistics(pages: DataFrame) -> DataFrame:
    """One row per (host, token): folded occurrence vector, pages, total, text below, range of its checksum."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found: dict[tuple[str, int], list] = {}
            for key, host, html in zip(*(batch.column(c).to_pylist() for c in ("key", "host", "html")), strict=True):
                page, own = Page(html or ""), {}
                size, check = page.weights()
                depth, free = [0] * len(page.key), page.kept({0})
                for k in range(len(page.key)):
                    depth[k] = depth[page.parent[k]] + 1 if k else 0
                    row = own.setdefault(page.key[k], [page.key[page.parent[k]] if k else None, page.name[k], depth[k], 0, 0, 0, free[k]])
                    row[3] += 1
                    row[4] += size[k]
                    row[5] ^= check[k]
                for k, text in page.runs:
                    if k >= 0 and (text := text.strip()):
                        row = own.setdefault(token(page.key[k], text), [page.key[k], TEXT, depth[k] + 1, 0, 0, 0, free[k]])
                        row[3] += 1
                for name, (above, role, deep, n, chars, crc, kept) in own.items():
                    print_ = zlib.crc32(f"{key}:{n}".encode()) << 31 ^ zlib.crc32(f"{n}:{key}".encode()) >> 1
                    row = found.get((host, name))
                    if row is None:
                        found[host, name] = [above, role, deep, print_, 1, n, chars, crc, crc, kept]
                    else:
                        row[3] ^= print_
                        row[4], row[5], row[6] = row[4] + 1, row[5] + n, row[6] + chars
                        row[7], row[8], row[9] = min(row[7], crc), max(row[8], crc), row[9] or kept
            rows = [(*k, *v) for k, v in found.items()]
            columns = list(zip(*rows, strict=True)) or [[]] * 12
            types = [pa.string(), pa.int64(), pa.int64(), pa.string(), pa.int32(), *[pa.int64()] * 6, pa.bool_()]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, types, strict=True)], names=[x.split()[0] for x in STATS.split(", ")])

    rows = pages.select(F.xxhash64("page_id", "url").alias("key"), host_of("url").alias("host"), "html").mapInArrow(count, STATS)
    aggregates = [F.bit_xor("fingerprint").alias("fingerprint"), *[F.sum(c).alias(c) for c in ("pages", "total", "size")], F.min("least").alias("least"), F.max("most").alias("most"), F.max("kept").alias("kept")]
    return rows.groupBy("host", "key").agg(*(F.min(c).alias(c) for c in ("above", "name", "depth")), *aggregates)


def _tag(name: str) -> str:
    return re.split(r"[.#]", name, maxsplit=1)[0]


def _structural(once: pd.DataFrame, whole: int) -> int | None:
    """The slot by occurrence and text alone, widened to an article or main element around it; None at the body."""
    tags = once["name"].map(_tag)
    can = once[(once["size"] >= SLOT_SHARE * whole) & (once["least"] != once["most"]) & ~tags.isin(LINES | INLINE | HEADINGS)]
    if not len(can):
        return None
    best = can.sort_values(["depth", "key"], ascending=[False, True]).iloc[0]
    if _tag(best["name"]) in ("", "html", "body"):
        return None
    known = once.set_index("key")
    slot, k = int(best["key"]), int(best["key"])
    while k in known.index:
        if _tag(known.at[k, "name"]) in ("article", "main"):
            slot = k
        k = known.at[k, "above"]
    return slot


def _named(valid: pd.DataFrame, n: int) -> int | None:
    """The slot by name: an article, main or content element, else the deepest with most of the varying text."""

    def rank(r) -> int:
        tag, _, mark = r["name"].partition(".")
        if tag == "article":
            return 3
        if tag == "main" or r["name"].endswith("#main"):
            return 2
        return int(not CONTENT.isdisjoint(WORD.findall(mark)) and r["total"] == r["pages"])

    can = valid[valid["kept"] & (valid["size"] > 0)]
    if n > 1:
        can = can[can["least"] != can["most"]]
    if not len(can):
        return None
    ranks = can.apply(rank, axis=1)
    best = can[ranks == ranks.max()]
    if ranks.max() > 0:
        return int(best.sort_values(["size", "key"], ascending=[False, True])["key"].iloc[0])
    best = best[(best["total"] == best["pages"]) & (best["size"] >= SLOT_SHARE * best["size"].max())]
    return int(best.sort_values(["depth", "key"], ascending=[False, True])["key"].iloc[0]) if len(best) else None


def deduce(rows: pd.DataFrame) -> pd.DataFrame:
    """The template of one host: its valid classes with their nesting, the content slot and the template's text."""
    n = int(rows.loc[rows["key"] == 0, "pages"].max())
    valid = rows[rows["key"] != 0].copy()
    valid["class"] = valid.groupby(["fingerprint", "pages", "total"], sort=True).ngroup()
    text = valid["name"] == TEXT
    elements = valid[~text]
    once = elements[(elements["total"] == n) & (elements["pages"] == n)]
    whole = int(rows.loc[rows["key"] == 0, "size"].max())
    slot = _structural(once, whole) if n > 1 else None
    slot = _named(elements, n) if slot is None else slot
    out = pd.DataFrame({"host": rows["host"].iloc[0], "key": valid["key"], "name": valid["name"], "equivalence_class": valid["class"].astype("int64")})
    known = set(elements["key"])
    out["nested_in"] = valid["above"].where(valid["above"].isin(known), 0).astype("int64")
    out["pages"], out["total"] = valid["pages"], valid["total"]
    out["slot"] = valid["key"] == (-1 if slot is None else slot)
    out["template"] = text & (n >= TEXT_PAGES) & (valid["pages"] >= TEXT_SHARE * n)
    return out


TEMPLATES = "host string, key long, name string, equivalence_class long, nested_in long, pages long, total long, slot boolean, template boolean"


def templates(pages: DataFrame) -> DataFrame:
    """Every host's template: tokens, their equivalence classes and nesting, which is the content slot and which is template text."""
    # text on too few pages for any host is left behind before tokens meet by host
    stats = token_statistics(pages).where((F.col("name") != TEXT) | (F.col("pages") >= TEXT_SHARE * TEXT_PAGES))
    # the urls alone tell how many pages a host has, so tokens are read once and need not be written between
    hosts = pages.groupBy(host_of("url").alias("host")).agg(F.count(F.lit(1)).alias("n"))
    valid = stats.join(hosts, "host").where((F.col("pages") >= LEAST_SHARE * F.col("n")) & ((F.col("name") != TEXT) | (F.col("pages") >= TEXT_SHARE * F.col("n")) & (F.col("n") >= TEXT_PAGES)))
    return valid.drop("n").groupBy("host").applyInPandas(deduce, TEMPLATES)


def extracted(pages: DataFrame) -> DataFrame:
    """page_id, url, text, n_chars for every row of `pages` (page_id, url, html)."""
    slots = templates(pages).where("slot or template").groupBy("host").agg(F.max(F.when(F.col("slot"), F.col("key"))).alias("slot_key"), F.collect_list(F.when(F.col("template"), F.col("key"))).alias("template"))
    slots = stored(slots, "slots")
    rows = pages.select("page_id", "url", "html", host_of("url").alias("host")).join(slots, "host", "left").select("page_id", "url", "slot_key", "template", "html")

    def extract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            own = zip(*(batch.column(c).to_pylist() for c in ("html", "slot_key", "template")), strict=True)
            texts = [Page(html).text(slot, frozenset(gone or ())) if html else "" for html, slot, gone in own]
            yield pa.RecordBatch.from_arrays([batch.column("page_id"), batch.column("url"), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], names=["page_id", "url", "text", "n_chars"])

    fields = [pages.schema["page_id"], pages.schema["url"], StructField("text", StringType())]
    return rows.mapInArrow(extract, StructType(fields).add("n_chars", "long"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extracted(spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url", "html"))


#: Holds for pages whose content element is one plain article element, as in the given tables.
ORACLE = r"""
WITH a AS (SELECT page_id, url, regexp_extract(coalesce(html, ''), '<article>(.*?)</article>', 1, 's') AS t FROM pages),
b AS (SELECT page_id, url, regexp_replace(regexp_replace(t, '</?(p|h[1-6]|br|li|ul|ol|div)( [^>]*)?>', ' ', 'g'), '<[^>]*>', '', 'g') AS t FROM a),
c AS (SELECT page_id, url, replace(replace(replace(replace(replace(t, '&lt;', '<'), '&gt;', '>'), '&quot;', '"'), '&#39;', ''''), '&amp;', '&') AS t FROM b),
d AS (SELECT page_id, url, trim(regexp_replace(t, '\s+', ' ', 'g')) AS text FROM c)
SELECT page_id, url, text, length(text)::BIGINT AS n_chars FROM d"""
