"""Graphs of markup: every element a node, nesting and references as edges."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphkw.functions.keys import edge_weight
from graphkw.model import AnnotatedGraph

ELEMENT = "page_id long, pos int, parent int, tag string, href string, kws array<string>"
# Elements that have no content and are never closed.
VOID = {"area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "source", "track", "wbr"}


def elements(pages: DataFrame) -> DataFrame:
    """One row per element, in document order; parent is -1 at the top. Unclosed elements end with their parent."""
    def run(batches):
        import re
        from html.parser import HTMLParser

        import pandas as pd

        class Walker(HTMLParser):
            def __init__(self):
                super().__init__()
                self.rows, self.open = [], []

            def handle_starttag(self, tag, attrs):
                self.rows.append([len(self.rows), self.open[-1] if self.open else -1, tag, dict(attrs).get("href"), set()])
                if tag not in VOID:
                    self.open.append(len(self.rows) - 1)

            def handle_endtag(self, tag):
                for i in range(len(self.open) - 1, -1, -1):
                    if self.rows[self.open[i]][2] == tag:
                        del self.open[i:]
                        break

            def handle_data(self, data):
                if self.open:
                    self.rows[self.open[-1]][4].update(re.findall("[a-z]+", data.lower()))

        for pdf in batches:
            out = []
            for page, html in zip(pdf["page_id"], pdf["html"]):
                w = Walker()
                w.feed(html or "")
                w.close()
                out += [(page, *r[:4], sorted(r[4])) for r in w.rows]
            yield pd.DataFrame(out, columns=[c.split()[0] for c in ELEMENT.split(", ")])

    return pages.select(F.col("page_id").cast("long").alias("page_id"), "html").mapInPandas(run, ELEMENT)


def dom_graph(pages: DataFrame) -> AnnotatedGraph:
    """Elements under their parents, anchors beside their targets; words of each element's own text."""
    e = elements(pages)
    name = lambda p: F.concat(F.lit("d"), F.col("page_id"), F.lit("_"), F.col(p))
    nest = e.where("parent >= 0").select(name("pos").alias("x"), name("parent").alias("y"))
    refs = e.where("href is not null and href <> ''").select(name("pos").alias("x"), F.concat(F.lit("h"), F.col("href")).alias("y"))
    pairs = nest.unionByName(refs).select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct()
    none = F.lit(None).cast("long")
    order = F.col("page_id") * 1_000_000 + F.col("pos")
    nodes = e.select(name("pos").alias("node"), F.col("tag").alias("kind"), order.alias("ord")).unionByName(refs.select(F.col("y").alias("node"), F.lit("target").alias("kind"), none.alias("ord")).distinct())
    return AnnotatedGraph(nodes, pairs.withColumn("w", edge_weight(F.col("a"), F.col("b"))), e.select(name("pos").alias("node"), F.explode("kws").alias("kw")))
