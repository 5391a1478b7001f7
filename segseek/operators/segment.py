"""Pages as segment trees: a tolerant parser, flat segmenters, and relational rules for content and description."""

from __future__ import annotations

from collections.abc import Iterator
from html.parser import HTMLParser

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

SEGMENTS = {"p": "paragraph", "table": "table", "ul": "list", "ol": "list", "dl": "list", **{f"h{k}": "heading" for k in range(1, 7)}}
SKIPPED = ("script", "style", "noscript", "template")
BLOCKS = ("div", "article", "section", "table", "ul", "ol", "dl", "nav", "footer", "header", "aside", "form", "p", *(f"h{k}" for k in range(1, 7)))
SCHEMA = (
    "site string, page_id long, element_id int, parent_id int, kind string, seg_type string, path array<int>, lft int, rgt int,"
    " is_atomic boolean, description string, content string, href string"
)


class TreeParser(HTMLParser):
    """Elements of one page, in page order; element 0 is the page."""

    def __init__(self, anchor_in_parent: str = "if_other_text", words: int = 12) -> None:
        super().__init__(convert_charrefs=True)
        self.rule, self.words = anchor_in_parent, words
        self.nodes = [{"parent": None, "type": "page", "tag": "", "lft": 0, "rgt": None, "own": [], "href": None, "alt": "", "path": [], "below": []}]
        self.open, self.clock, self.skip, self.title, self.in_title = [0], 0, 0, [], False
        self.caption: list[str] | None = None

    def tick(self) -> int:
        self.clock += 1
        return self.clock

    def push(self, kind: str, tag: str, href: str | None = None) -> None:
        parent = self.open[-1]
        siblings = self.nodes[parent]["below"]
        siblings.append(len(self.nodes))
        path = [*self.nodes[parent]["path"], len(siblings)]
        self.nodes.append({"parent": parent, "type": kind, "tag": tag, "lft": self.tick(), "rgt": None, "own": [], "href": href, "alt": "", "path": path, "below": []})
        self.open.append(len(self.nodes) - 1)

    def pop(self, tag: str, within: tuple[str, ...] = ()) -> None:
        for k in range(len(self.open) - 1, 0, -1):
            if self.nodes[self.open[k]]["tag"] == tag:
                for n in reversed(self.open[k:]):
                    self.nodes[n]["rgt"] = self.tick()
                del self.open[k:]
                return
            if self.nodes[self.open[k]]["tag"] in within:
                return

    def handle_starttag(self, tag: str, attrs: list) -> None:
        if tag in SKIPPED:
            self.skip += 1
        elif tag == "title":
            self.in_title = True
        if tag in BLOCKS:
            self.pop("p", ("table",))
        if tag == "img":
            self.nodes[self.open[-1]]["alt"] += dict(attrs).get("alt") or ""
        elif tag == "a":
            self.pop("a", ("table",))
            self.push("link", "a", dict(attrs).get("href"))
        elif tag in SEGMENTS:
            self.push(SEGMENTS[tag], tag)
        elif tag in ("tr", "caption", "li"):
            self.nodes[self.open[-1]]["own"].append((tag, ""))

    def handle_endtag(self, tag: str) -> None:
        if tag in SKIPPED:
            self.skip = max(0, self.skip - 1)
        elif tag == "title":
            self.in_title = False
        elif tag in SEGMENTS or tag == "a":
            self.pop(tag, () if tag == "table" else ("table",))

    def handle_data(self, data: str) -> None:
        if self.in_title:
            self.title.append(data)
        elif not self.skip and data.strip():
            self.nodes[self.open[-1]]["own"].append(("", data))

    def rows(self, site: str | None, page_id: int | None) -> list[dict]:
        self.close()
        for n in self.nodes:
            if n["rgt"] is None:
                n["rgt"] = self.tick()
        squeeze = lambda parts: " ".join(" ".join(parts).split())
        texts, heading, out = {}, "", []
        for k in range(len(self.nodes) - 1, -1, -1):
            n = self.nodes[k]
            own = squeeze(t for _, t in n["own"])
            segments = [texts[c] for c in n["below"] if self.nodes[c]["type"] != "link"]
            anchors = [texts[c] for c in n["below"] if self.nodes[c]["type"] == "link"]
            take = anchors if self.rule == "always" or (self.rule == "if_other_text" and (own or any(segments))) else []
            texts[k] = squeeze([own, *take, *segments])
        for k, n in enumerate(self.nodes):
            own, kind = squeeze(t for _, t in n["own"]), n["type"]
            first = " ".join(texts[k].split(". ")[0].split()[: self.words])
            if kind == "heading":
                heading = texts[k]
            rows = "".join(f"\n{t}" if tag in ("tr", "caption", "li") else f" {t}" for tag, t in n["own"]).strip().split("\n")
            description = {"page": squeeze(self.title), "heading": texts[k], "list": heading or squeeze(rows[:1]), "table": squeeze(rows[:1]), "link": own or squeeze([n["alt"]])}.get(kind, first)
            out.append({
                "site": site, "page_id": page_id, "element_id": k, "parent_id": n["parent"], "kind": "link" if kind == "link" else "segment", "seg_type": kind, "path": n["path"],
                "lft": n["lft"], "rgt": n["rgt"], "is_atomic": n["rgt"] - n["lft"] == 1, "description": description, "content": texts[k] if kind != "link" else "", "href": n["href"],
            })
        return out


def parse_pages(pages: DataFrame, anchor_in_parent: str = "if_other_text") -> DataFrame:
    """elements of pages (site, page_id, html): parsed in Arrow batches, without a shuffle."""

    def parse(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            for at in range(0, len(pdf), 200):
                out = []
                for site, page_id, html in pdf.iloc[at : at + 200].itertuples(index=False):
                    p = TreeParser(anchor_in_parent)
                    p.feed(html or "")
                    out += p.rows(site, page_id)
                made = pd.DataFrame(out)
                yield made.assign(parent_id=made["parent_id"].astype("Int32"))

    return pages.select("site", "page_id", "html").mapInPandas(parse, SCHEMA)


def parse_flat(pages: DataFrame) -> DataFrame:
    """(page_id, pos, seg_type, content): headings and paragraphs of simple markup, by regular expressions in the JVM."""
    body = F.regexp_replace(F.col("html"), "(?s)<script.*?</script>|<style.*?</style>|<!--.*?-->|<head.*?</head>|<footer.*?</footer>|<nav.*?</nav>|<div class=\"ad\">.*?</div>", " ")
    blocks = F.regexp_extract_all(body, F.lit("(?s)<(?:h1|p)>[^<]*(?:<(?:b|br|/b)>[^<]*)*"), 0)
    rows = pages.filter("html is not null").select("page_id", F.posexplode(blocks).alias("pos", "b"))
    text = F.trim(F.regexp_replace(F.regexp_replace(F.regexp_replace("b", "<[^>]*>", " "), "&amp;", "&"), "[ \t\n\r]+", " "))
    kind = F.when(F.col("b").startswith("<h1>"), "heading").otherwise("paragraph")
    return rows.select("page_id", F.col("pos").cast("int").alias("pos"), kind.alias("seg_type"), text.alias("content")).filter("content <> ''")


FLAT_SQL = r"""
SELECT page_id, CAST(pos - 1 AS INTEGER) AS pos, CASE WHEN starts_with(b, '<h1>') THEN 'heading' ELSE 'paragraph' END AS seg_type, content FROM (
  SELECT page_id, pos, b, trim(regexp_replace(regexp_replace(regexp_replace(b, '<[^>]*>', ' ', 'g'), '&amp;', '&', 'g'), '[ \t\n\r]+', ' ', 'g')) AS content FROM (
    SELECT page_id, unnest(bs) AS b, generate_subscripts(bs, 1) AS pos FROM (
      SELECT page_id, regexp_extract_all(regexp_replace(html, '(?s)<script.*?</script>|<style.*?</style>|<!--.*?-->|<head.*?</head>|<footer.*?</footer>|<nav.*?</nav>|<div class="ad">.*?</div>', ' ', 'g'),
        '(?s)<(?:h1|p)>[^<]*(?:<(?:b|br|/b)>[^<]*)*') AS bs FROM pages WHERE html IS NOT NULL))) WHERE content <> ''"""


def parse_xml(records: DataFrame, names: list[str]) -> DataFrame:
    """(page_id, element_id, description, content): elements of self-describing markup, each described by its own name.

    records: (page_id, xml), one record each; names are the elements wanted, children of the record's root, numbered from
    1 in this order. An element that a record lacks makes no row; neither does a null or malformed record.
    """
    parsed = records.select("page_id", F.from_xml("xml", ", ".join(f"`{n}` STRING" for n in names)).alias("r"))
    elements = F.array(*(F.struct(F.lit(n).alias("description"), F.col(f"r.`{n}`").alias("content")) for n in names))
    rows = parsed.select("page_id", F.posexplode(elements).alias("pos", "e")).filter("e.content is not null")
    return rows.select("page_id", (F.col("pos") + 1).alias("element_id"), "e.description", "e.content")


def lines(documents: DataFrame) -> DataFrame:
    """(doc_id, line, content): the lines of documents as paragraphs, without empty ones."""
    rows = documents.filter("text is not null").select("doc_id", F.posexplode(F.split("text", "\n")).alias("line", "content"))
    return rows.filter("content <> ''")


def rollup_content(elements: DataFrame) -> DataFrame:
    """(site, page_id, element_id, content): own texts of all that lies in an element's scope, in page order.

    elements: (site, page_id, element_id, lft, rgt, own). A range join inside each page.
    """
    keys = ["site", "page_id"]
    inner = elements.select(*keys, F.col("lft").alias("cl"), F.col("own").alias("text"))
    joined = elements.select(*keys, "element_id", "lft", "rgt").join(inner, keys).filter("cl between lft and rgt")
    parts = F.transform(F.array_sort(F.collect_list(F.struct("cl", "text"))), lambda x: x.text)
    return joined.groupBy(*keys, "element_id").agg(F.trim(F.array_join(F.filter(parts, lambda t: t != ""), " ")).alias("content"))


def attach_links(elements: DataFrame) -> DataFrame:
    """(site, page_id, element_id, parent): the smallest segment around each link."""
    keys = ["site", "page_id"]
    links = elements.filter("kind = 'link'").select(*keys, "element_id", F.col("lft").alias("ll"), F.col("rgt").alias("lr"))
    around = links.join(elements.filter("kind = 'segment'").select(*keys, F.col("element_id").alias("parent"), "lft", "rgt"), keys)
    inside = around.filter("lft < ll and rgt > lr")
    return inside.groupBy(*keys, "element_id").agg(F.min_by("parent", F.col("rgt") - F.col("lft")).alias("parent"))


def preceding_heading(elements: DataFrame) -> DataFrame:
    """Segments plus the description of the last heading before each on its page."""
    w = Window.partitionBy("site", "page_id").orderBy("lft").rowsBetween(Window.unboundedPreceding, -1)
    title = F.last(F.when(F.col("seg_type") == "heading", F.col("description")), ignorenulls=True).over(w)
    return elements.filter("kind = 'segment'").withColumn("heading", title)
