"""SimHash near-duplicates by anchor-point covering.

Fingerprint: word shingles hashed with XXH64; a bit is set when set in over half of the hashes. Links
join fingerprints that differ in at most ``radius`` bits. Only distinct fingerprints are compared.

Covering: the first 63 bits are nine blocks of seven; each block is covered by the perfect repetition
code {0000000, 1111111} (radius 3), so an anchor is one of 2^9 codewords and the product's covering
radius is 27. A fingerprint's home is its nearest anchor. A fingerprint is replicated to every anchor
that can be the home of some fingerprint within ``radius`` of it: those lie within covering radius plus
radius, and a block changes home only by paying its margin in flipped bits, so the few affordable
sets of blocks name them all. Any linked pair therefore meets at an anchor. At an anchor the pairs are
found by four 16-bit bands (three flips leave one band equal), crowded bands by three of six bands.
Larger corpora use a longer product code (``block`` 5 or 3): more anchors of fewer fingerprints each.

The pipeline's stage (``similar``) takes distinct 5-word shingles and a Jaccard similarity of about 0.8. A text of
that likeness differs in 15 % of the bits, so its sketch is 256 bits wide and its anchors cover more: each 16-bit
quarter of the first word has every 16-bit word as anchors (covering radius zero), and goes to those within one bit.
Two sketches with a quarter within two bits meet at the anchor between them; they link when their shingle counts
are within 4 to 5 and at most ``NEAR_BITS`` of the 256 bits differ. This rule is the same at every size.

Edge cases: null and empty texts have fingerprint zero and link as any other; texts of fewer words
than the shingle are one shingle; repeated rows share a fingerprint; an empty table gives no rows.
"""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from graphkw.llm import common
from graphkw.llm.common import mix64
from graphkw.llm.components import connected_components

SHINGLE = 3
RADIUS = 3
SEED = 42
CROWD = 64
#: The pipeline's stage: words in a shingle, 64-bit words in a sketch, differing bits of a link (0.176 of them; a Jaccard similarity of 0.8 expects 0.151).
NEAR_SHINGLE = 5
NEAR_WORDS = 4
NEAR_BITS = 45
#: Replicas of one comparing task, about.
NEAR_GROUP = 1 << 15
#: Distinct fingerprints up to which a block length is used; the last has no bound.
BLOCKS = ((1 << 22, 7), (1 << 27, 5), (None, 3))


def shingle_hashes(text: str, shingle: int):
    """numpy: the XXH64 of every word shingle, repeats included; none for a text without words."""
    import numpy as np
    import xxhash

    words = text.encode("utf-8", "surrogatepass").lower().split()  # bytes: lower() is A-Z alone, split() the ASCII white space
    if not words:
        return np.zeros(0, np.uint64)
    if len(words) <= shingle:
        return np.array([xxhash.xxh64_intdigest(b" ".join(words), SEED)], np.uint64)
    # Every shingle is a slice of the joined words: cut at word starts and ends instead of joining again.
    joined = memoryview(b" ".join(words))
    ends, at = [], -1
    for w in words:
        at += len(w) + 1
        ends.append(at)
    digest, s = xxhash.xxh64_intdigest, SEED
    starts = [0, *[e + 1 for e in ends]]
    return np.array([digest(joined[a:b], s) for a, b in zip(starts, ends[shingle - 1 :])], np.uint64)


def majority(h):
    """numpy: (n, k) hashes -> k words whose bits are set where set in over half of the n."""
    import numpy as np

    n, k = h.shape
    bits = np.zeros(64 * k, np.int64)
    for lo in range(0, n, 8192):
        part = np.ascontiguousarray(h[lo : lo + 8192])
        bits += np.unpackbits(part.view(np.uint8).reshape(len(part), -1), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return np.packbits(2 * bits > n, bitorder="little").view(np.uint64)


def text_fingerprint(text: str, shingle: int = SHINGLE) -> int:
    """The 64-bit fingerprint of one text."""
    return int(majority(shingle_hashes(text, shingle).reshape(-1, 1))[0])


def text_sketch(text: str, shingle: int = NEAR_SHINGLE, words: int = NEAR_WORDS):
    """numpy: the number of distinct shingles, and the sketch's words."""
    import numpy as np

    h = np.unique(shingle_hashes(text, shingle))
    wide = np.stack([h, *(mix64(h + np.uint64(w)) for w in range(1, words))], 1)
    return len(h), majority(wide)


def _text_key():
    return F.xxhash64(F.coalesce("text", F.lit("")))


def fingerprints(documents: DataFrame, shingle: int = SHINGLE) -> DataFrame:
    """rid, doc_id, text_key (a hash of the text), fp (the unsigned fingerprint's bits as a long)."""
    common.tuned(documents.sparkSession)

    def run(batches):
        import numpy as np
        import pyarrow as pa

        for b in batches:
            fp = np.array([text_fingerprint(t, shingle) for t in b.column(3).to_pylist()], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), b.column(2), pa.array(fp)], names=["rid", "doc_id", "text_key", "fp"])

    src = documents.select(F.monotonically_increasing_id().alias("rid"), F.col("doc_id").cast("long").alias("doc_id"), _text_key().alias("text_key"), F.coalesce("text", F.lit("")).alias("text"))
    return src.mapInArrow(run, "rid long, doc_id long, text_key long, fp long")


def block_length(distinct: int) -> int:
    return next(b for most, b in BLOCKS if most is None or distinct <= most)


def anchors_of(fp, block: int, radius: int = RADIUS):
    """numpy: (row, anchor) of every anchor each fingerprint is replicated to."""
    import numpy as np

    n_blocks = 64 // block
    mask = np.uint64((1 << block) - 1)
    ones = np.stack([np.bitwise_count((fp >> np.uint64(block * i)) & mask) for i in range(n_blocks)], 1).astype(np.int16)
    home = (ones > block // 2) @ (1 << np.arange(n_blocks, dtype=np.int64))
    margin = np.abs(2 * ones - block) // 2 + 1  # flips that move a block to the other codeword
    rows, anchors = [np.arange(len(fp))], [home]
    for k in range(1, radius + 1):
        for some in combinations(range(n_blocks), k):
            at = np.flatnonzero(margin[:, some].sum(1) <= radius)
            if len(at):
                rows.append(at)
                anchors.append(home[at] ^ sum(1 << i for i in some))
    return np.concatenate(rows), np.concatenate(anchors)


def _bands(fp, n: int):
    import numpy as np

    edges = [64 * i // n for i in range(n + 1)]
    return [(fp >> np.uint64(a)) & np.uint64((1 << (b - a)) - 1) for a, b in zip(edges, edges[1:])]


def linked_pairs(fp, radius: int = RADIUS):
    """numpy: index pairs of distinct fingerprints within radius; yields arrays (i, j), maybe with repeats."""
    import numpy as np

    def within(keys, rows, crowd):
        order = np.argsort(keys, kind="stable")
        rows, keys = rows[order], keys[order]
        starts = np.flatnonzero(np.r_[True, keys[1:] != keys[:-1]])
        sizes = np.diff(np.r_[starts, len(keys)])
        if crowd:
            big = sizes > CROWD
            for s, n in zip(starts[big], sizes[big]):
                yield "crowd", rows[s : s + n]
            keep = np.repeat(~big, sizes)
            rows, keys = rows[keep], keys[keep]
        for d in range(1, len(keys)):
            same = np.flatnonzero(keys[d:] == keys[:-d])
            if not len(same):
                break
            i, j = rows[same], rows[same + d]
            ok = np.bitwise_count(fp[i] ^ fp[j]) <= radius
            if ok.any():
                yield "pairs", (i[ok], j[ok])

    for band in _bands(fp, radius + 1):
        for kind, got in within(band, np.arange(len(fp)), True):
            if kind == "pairs":
                yield got
                continue
            fine = _bands(fp[got], 2 * radius)
            for some in combinations(range(2 * radius), radius):
                key = fine[some[0]]
                for b in some[1:]:
                    key = (key << np.uint64(16)) | fine[b]
                for _, pair in within(key, got, False):
                    yield pair


def local_stars(n: int, pairs):
    """Union-find over index pairs; returns each index's least member."""
    import numpy as np

    root = np.arange(n)
    for i, j in pairs:
        while True:  # hook larger roots below smaller ones until all these pairs agree
            a, b = root[i], root[j]
            differ = a != b
            if not differ.any():
                break
            np.minimum.at(root, np.maximum(a, b)[differ], np.minimum(a, b)[differ])
            while True:
                up = root[root]
                if (up == root).all():
                    break
                root = up
    return root


def links(distinct: DataFrame, radius: int = RADIUS, block: int | None = None) -> DataFrame:
    """(a, b): edges that connect exactly the fingerprints linked directly or by a chain at an anchor.

    At most one edge per replica: each anchor's linked fingerprints point to their least member.
    """
    block = block or block_length(distinct.count())

    def replicate(batches):
        import numpy as np
        import pyarrow as pa

        for b in batches:
            fp = b.column(0).to_numpy().view(np.uint64)
            for lo in range(0, len(fp), 4096):
                part = fp[lo : lo + 4096]
                rows, anchors = anchors_of(part, block, radius)
                yield pa.RecordBatch.from_arrays([pa.array(anchors), pa.array(part[rows].view(np.int64))], names=["anchor", "fp"])

    def compare(pdf):
        import numpy as np
        import pandas as pd

        fp = np.sort(pdf["fp"].to_numpy().view(np.uint64))
        root = local_stars(len(fp), linked_pairs(fp, radius))
        at = np.flatnonzero(root != np.arange(len(fp)))
        return pd.DataFrame({"a": fp[at].view(np.int64), "b": fp[root[at]].view(np.int64)})

    replicas = distinct.mapInArrow(replicate, "anchor long, fp long")
    return replicas.groupBy("anchor").applyInPandas(compare, "a long, b long").distinct()


def near_duplicates(documents: DataFrame, radius: int = RADIUS, shingle: int = SHINGLE) -> DataFrame:
    """rid, doc_id, text_key, fp, component_id (the least doc_id that can be reached over links), component."""
    marked = common.written(fingerprints(documents, shingle), "simhash")
    distinct = marked.groupBy("fp").agg(F.min("doc_id").alias("least"))
    edges = common.written(links(distinct.select("fp"), radius), "simhash_links")
    comps = connected_components(edges)
    of_fp = distinct.join(comps, distinct["fp"] == comps["node"], "left").select("fp", "least", F.coalesce("component", "fp").alias("component"))
    least = of_fp.groupBy("component").agg(F.min("least").alias("component_id"))
    labels = of_fp.join(least, "component").select("fp", "component_id", "component")
    return marked.join(labels, "fp")


def near_duplicate_report(documents: DataFrame) -> DataFrame:
    """doc_id, fingerprint (16 lowercase hex digits), component_id."""
    found = near_duplicates(documents)
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def sketches(documents: DataFrame) -> DataFrame:
    """doc_id, text_key, n (distinct shingles), k0.. (the sketch's words as longs) of every document."""
    common.tuned(documents.sparkSession)
    names = [f"k{w}" for w in range(NEAR_WORDS)]

    def run(batches):
        import numpy as np
        import pyarrow as pa

        for b in batches:
            found = [text_sketch(t) for t in b.column(2).to_pylist()]
            words = np.array([w for _, w in found], np.uint64).reshape(-1, NEAR_WORDS).view(np.int64)
            cols = [pa.array(np.ascontiguousarray(words[:, i])) for i in range(NEAR_WORDS)]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array([n for n, _ in found], pa.int64()), *cols], names=["doc_id", "text_key", "n", *names])

    src = documents.select(F.col("doc_id").cast("long").alias("doc_id"), _text_key().alias("text_key"), F.coalesce("text", F.lit("")).alias("text"))
    return src.mapInArrow(run, "doc_id long, text_key long, n long, " + ", ".join(f"{c} long" for c in names))


def alike(k, n, i, j):
    """numpy: which index pairs (i, j) link."""
    import numpy as np

    ok = np.zeros(max(len(i), len(j)), bool)
    i, j = np.broadcast_arrays(i, j)
    half = np.bitwise_count(k[i, :2] ^ k[j, :2]).sum(1, dtype=np.int64)
    at = np.flatnonzero((half <= NEAR_BITS) & (5 * np.minimum(n[i], n[j]) >= 4 * np.maximum(n[i], n[j])))
    ok[at] = half[at] + np.bitwise_count(k[i[at], 2:] ^ k[j[at], 2:]).sum(1, dtype=np.int64) <= NEAR_BITS
    return ok


def meetings(anchor, k, n):
    """numpy: yields linked index pairs that connect the linked rows of each anchor; rows sorted by anchor."""
    import numpy as np

    starts = np.flatnonzero(np.r_[True, anchor[1:] != anchor[:-1]])
    sizes = np.diff(np.r_[starts, len(anchor)])
    few = np.flatnonzero(np.repeat(sizes <= CROWD, sizes))
    keys = anchor[few]
    for d in range(1, len(keys)):
        same = np.flatnonzero(keys[d:] == keys[:-d])
        if not len(same):
            break
        i, j = few[same], few[same + d]
        ok = alike(k, n, i, j)
        if ok.any():
            yield i[ok], j[ok]
    for s, size in zip(starts[sizes > CROWD], sizes[sizes > CROWD]):
        left = np.arange(s, s + size)
        while len(left):  # from row to linked row: members found are not compared with each other
            front, left = [left[:1]], left[1:]
            while front and len(left):
                some = front.pop()
                for one in some:
                    ok = alike(k, n, np.array([one]), left)
                    if ok.any():
                        yield np.full(int(ok.sum()), one), left[ok]
                        front.append(left[ok])
                        left = left[~ok]
                    if not len(left):
                        break


def sketch_links(distinct: DataFrame) -> DataFrame:
    """(a, b): edges that connect exactly the linked rows of (id, n, k0..); at most one per row and task."""
    names = [f"k{w}" for w in range(NEAR_WORDS)]
    per_anchor = max(1, distinct.count() * 68 >> 18)
    shift = min(8, max(0, (NEAR_GROUP // per_anchor).bit_length() - 1))  # neighbouring anchors of one task

    def replicate(batches):
        import numpy as np
        import pyarrow as pa

        flips = np.r_[0, 1 << np.arange(16)]
        for b in batches:
            for lo in range(0, len(b), 1024):
                part = b.slice(lo, 1024)
                first = part.column(2).to_numpy().view(np.uint64)
                quarter = np.stack([(first >> np.uint64(16 * q)) & np.uint64(0xFFFF) for q in range(4)], 1).astype(np.int64)
                anchors = ((quarter[:, :, None] ^ flips) + (np.arange(4) << 16)[None, :, None]).reshape(-1)
                rows = pa.array(np.repeat(np.arange(len(part)), 4 * len(flips)))
                yield pa.RecordBatch.from_arrays([pa.array(anchors >> shift, pa.int32()), pa.array(anchors, pa.int32()), *(c.take(rows) for c in part.columns)], names=["task", "anchor", "id", "n", *names])

    def compare(pdf):
        import numpy as np
        import pandas as pd

        pdf = pdf.sort_values(["anchor", "id"])
        ids, at = np.unique(pdf["id"].to_numpy(), return_inverse=True)
        k = pdf[names].to_numpy().view(np.uint64)
        pairs = ((at[i], at[j]) for i, j in meetings(pdf["anchor"].to_numpy(), k, pdf["n"].to_numpy()))
        root = local_stars(len(ids), pairs)
        some = np.flatnonzero(root != np.arange(len(ids)))
        return pd.DataFrame({"a": ids[some], "b": ids[root[some]]})

    kinds = "id long, n long, " + ", ".join(f"{c} long" for c in names)
    replicas = distinct.select("id", "n", *names).mapInArrow(replicate, f"task int, anchor int, {kinds}")
    return replicas.groupBy("task").applyInPandas(compare, "a long, b long").distinct()


def similar(documents: DataFrame) -> DataFrame:
    """doc_id, text_key, component (equal for documents linked directly or by a chain)."""
    key = ["n", *(f"k{w}" for w in range(NEAR_WORDS))]
    marked = common.written(sketches(documents), "sketches")
    distinct = common.written(marked.select(*key).distinct().withColumn("id", F.monotonically_increasing_id()), "sketch_ids")
    edges = common.written(sketch_links(distinct), "sketch_links")
    comps = connected_components(edges)
    of_sketch = distinct.join(comps, distinct["id"] == comps["node"], "left").select(*key, F.coalesce("component", "id").alias("component"))
    return marked.join(of_sketch, key).select("doc_id", "text_key", "component")


def keep_one(documents: DataFrame) -> DataFrame:
    """One row of each group of near duplicates (least doc_id; of rows with one id, the least hash of the text).

    Rows that share an id but are no near duplicates are groups apart, and each keeps its row. Rows without a
    doc_id stay. Columns as they were.
    """
    found = similar(documents.where("doc_id is not null"))
    keep = found.groupBy("component").agg(F.min(F.struct("doc_id", "text_key")).alias("one")).select("one.doc_id", F.col("one.text_key").alias("near_key"))
    key = _text_key()
    rest = documents.where("doc_id is not null").join(keep, (documents["doc_id"].cast("long") == keep["doc_id"]) & (key == keep["near_key"]), "left_semi")
    same = Window.partitionBy("doc_id", key).orderBy("text")
    first = rest.select(*documents.columns, F.row_number().over(same).alias("near_nth")).where("near_nth = 1").drop("near_nth")
    return first.select(*documents.columns).unionByName(documents.where("doc_id is null"))
