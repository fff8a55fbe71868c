"""Benchmark decontamination with one Aho-Corasick automaton.

Items become word windows over normalised text (A-Z lower-cased; words are runs of digits, letters
and non-ASCII code points); all windows form one automaton per block of items. Each document is
normalised once, scanned once per block, and hits are mapped back to words and to offsets in the
original text. The benchmark is collected only in blocks of a checked size, so it may be of any size.

Edge cases: null and empty texts have no words and are never hit; an item shorter than the window is
one window, an item without words has none; repeated items all count; an empty benchmark hits nothing.
"""

from __future__ import annotations

import hashlib

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphkw.llm import common
from graphkw.llm.common import worker_cache

WINDOW = 10
#: Bytes of item text in one automaton: bounds what is collected and shipped at a time.
BLOCK_BYTES = 16 << 20

#: Lower-cases A-Z and turns every ASCII character that is not a digit or a letter into a space.
FOLD = bytes(c + 32 if 65 <= c <= 90 else c if 48 <= c <= 57 or 97 <= c <= 122 or c >= 128 else 32 for c in range(256))


def fold_words(text: str | None) -> list[bytes]:
    return (text or "").encode("utf-8", "surrogatepass").translate(FOLD).split()


def windows(words: list[bytes], size: int = WINDOW) -> list[bytes]:
    if not words:
        return []
    return [b" ".join(words[i : i + size]) for i in range(max(1, len(words) - size + 1))]


def item_blocks(benchmark: DataFrame, block_bytes: int = BLOCK_BYTES) -> list[list[tuple[str, str]]]:
    """The items, in lists of bounded size. The driver holds one benchmark, never the corpus."""
    blocks, now, size = [], [], 0
    for r in benchmark.select(F.col("item_id").cast("string"), F.coalesce("text", F.lit(""))).toLocalIterator():
        now.append((r[0], r[1]))
        size += len(r[1].encode())
        if size >= block_bytes:
            blocks.append(now)
            now, size = [], 0
    return [*blocks, now] if now else blocks


class Matcher:
    """The automaton over one block's windows."""

    def __init__(self, items: list[tuple[str, str]], size: int = WINDOW):
        import ahocorasick

        at: dict[str, tuple[int, set[str]]] = {}
        for item, text in items:
            for w in windows(fold_words(text), size):
                at.setdefault(f" {w.decode('latin-1')} ", (w.count(b" ") + 1, set()))[1].add(item)
        self.auto = ahocorasick.Automaton()
        for key, (n, who) in at.items():
            self.auto.add_word(key, (len(key), n, sorted(who)))
        self.empty = not at
        if at:
            self.auto.make_automaton()

    def hits(self, folded: str) -> list[tuple[int, int, list[str]]]:
        """(start in folded, words, items) for each occurrence; folded has a space before and after every word."""
        return [] if self.empty else [(end - size + 1, n, who) for end, (size, n, who) in self.auto.iter(folded)]


def _folded(words: list[bytes]) -> str:
    return f" {b' '.join(words).decode('latin-1')} " if words else ""


def hit_words(folded: str, hits) -> list[tuple[int, int]]:
    """Disjoint ascending ranges of word positions that the hits cover."""
    import numpy as np

    if not hits:
        return []
    spaces = np.flatnonzero(np.frombuffer(folded.encode("latin-1"), np.uint8) == 32)
    first = np.searchsorted(spaces, [h[0] for h in hits])
    out: list[list[int]] = []
    for a, b in sorted(zip(first.tolist(), (first + [h[1] for h in hits]).tolist())):
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], b)
        else:
            out.append([a, b])
    return [(a, b) for a, b in out]


def original_spans(text: str, ranges: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Word ranges as code-point offsets in the text they came from."""
    import re

    if not ranges:
        return []
    words = [(m.start(), m.end()) for m in re.finditer(r"[^\x00-\x2f\x3a-\x40\x5b-\x60\x7b-\x7f]+", text)]
    return [(words[a][0], words[b - 1][1]) for a, b in ranges]


FOUND = "doc_id long, n_words long, ranges array<struct<first:int,last:int>>, items array<string>, spans array<struct<start:int,end:int>>"


def _shipped(benchmark: DataFrame, block_bytes: int) -> list:
    """(key, broadcast items) per block."""
    sc = benchmark.sparkSession.sparkContext
    return [(hashlib.sha256(repr(b).encode()).hexdigest(), sc.broadcast(b)) for b in item_blocks(benchmark, block_bytes)]


def _matchers(blocks: list, size: int) -> list[Matcher]:
    return [worker_cache(f"decontaminate:{key}:{size}", lambda b=b: Matcher(b.value, size)) for key, b in blocks]


def contamination(documents: DataFrame, benchmark: DataFrame, size: int = WINDOW, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """One row per document: its words, covered word ranges, item ids and spans in the original text."""
    common.tuned(documents.sparkSession)
    blocks = _shipped(benchmark, block_bytes)

    def run(batches):
        import pyarrow as pa

        matchers = _matchers(blocks, size)
        pair = lambda a, b: pa.list_(pa.struct([(a, pa.int32()), (b, pa.int32())]))
        for b in batches:
            out: tuple[list, ...] = ([], [], [], [])
            for text in b.column(1).to_pylist():
                words = fold_words(text)
                folded = _folded(words)
                hits = [h for m in matchers for h in m.hits(folded)]
                ranges = hit_words(folded, hits)
                out[0].append(len(words))
                out[1].append([{"first": x, "last": y - 1} for x, y in ranges])
                out[2].append(sorted({i for h in hits for i in h[2] if i is not None}))
                out[3].append([{"start": x, "end": y} for x, y in original_spans(text, ranges)])
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(out[0], pa.int64()), pa.array(out[1], pair("first", "last")), pa.array(out[2], pa.list_(pa.string())), pa.array(out[3], pair("start", "end"))], names=["doc_id", "n_words", "ranges", "items", "spans"])

    src = documents.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    return src.mapInArrow(run, FOUND)


def drop_contaminated(documents: DataFrame, benchmark: DataFrame, size: int = WINDOW, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """The documents without any hit, all columns as they were."""
    common.tuned(documents.sparkSession)
    blocks, at = _shipped(benchmark, block_bytes), documents.columns.index("text")

    def run(batches):
        import pyarrow as pa

        matchers = _matchers(blocks, size)
        for b in batches:
            folded = [_folded(fold_words(t)) for t in b.column(at).to_pylist()]
            yield b.filter(pa.array([not any(m.hits(f) for m in matchers) for f in folded], pa.bool_()))

    return documents.mapInArrow(run, documents.schema)


def contamination_report(documents: DataFrame, benchmark: DataFrame) -> DataFrame:
    """doc_id, n_words, n_hit, n_items, items_sha256, contaminated."""
    hit = F.aggregate("ranges", F.lit(0).cast("long"), lambda a, r: a + (r["last"] - r["first"] + 1))
    return contamination(documents, benchmark).select(
        "doc_id", "n_words", hit.alias("n_hit"), F.size("items").cast("long").alias("n_items"), F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), (hit > 0).alias("contaminated"),
    )


ORACLE = r"""
with d as (select doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') w from documents),
b as (select cast(item_id as varchar) item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') w from benchmark),
bw as (select distinct item_id, least(10, len(w)) n, array_to_string(w[i:i+9], ' ') s from (select item_id, w, unnest(range(1, greatest(2, len(w) - 8))) i from b where len(w) > 0)),
sizes as (select distinct n from bw),
dw as (select doc_id, i, n, array_to_string(w[i:i+n-1], ' ') s from (select doc_id, w, n, unnest(range(1, len(w) - n + 2)) i from d, sizes where len(w) >= n)),
h as (select distinct doc_id, i, dw.n, item_id from dw join bw on dw.s = bw.s and dw.n = bw.n),
c as (select doc_id, count(distinct p) n_hit from (select doc_id, unnest(range(i, i + n)) p from h) group by 1),
t as (select doc_id, count(*) n_items, string_agg(item_id, ',' order by item_id) ids from (select distinct doc_id, item_id from h) group by 1)
select d.doc_id, cast(len(w) as bigint) n_words, coalesce(n_hit, 0) n_hit, coalesce(n_items, 0) n_items, sha256(coalesce(ids, '')) items_sha256, coalesce(n_hit, 0) > 0 contaminated
from d left join c using (doc_id) left join t using (doc_id)"""
