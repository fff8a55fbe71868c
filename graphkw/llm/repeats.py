"""Exact removal of repeated byte strings by prefix-free-style parsing.

Rolling-hash triggers cut every document into phrases (see ``phrases``): the dictionary is the set of
distinct phrases, the parse the phrases' order in the documents. Copied text repeats phrases, so the
questions are asked of the dictionary: which triggers occur in several documents, which document holds
each of their phrases first, and, only where one trigger has differing phrases of differing first
documents, which holds each window of a phrase first. A byte goes when a window over it starts in a
document of smaller id. Nothing is compared pair by pair; a phrase counts once per block.

On a cluster the suffix order of the dictionary is not needed as such: windows that agree for 50 bytes
are neighbours in it, and grouping them by hash finds the same neighbours without a global sort.

Edge cases: null and empty texts keep nothing and lose nothing; texts under 50 bytes are kept; rows of
equal id never remove each other's bytes; a null id is larger than every id; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphkw.llm import common
from graphkw.llm.blocks import NULL_ID, cut_by_range, range_bits, unpack_block, write_blocks
from graphkw.llm.phrases import WINDOW, Phrases

#: Raw bytes of text behind one hash range: bounds what one group holds in a Python worker.
RANGE_BYTES = 6 << 20
SENT = "range int, block long, payload binary"
REPORT = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, spans array<struct<start:int,end:int>>"


def _rows(rows: list[tuple[int, int, bytes]]):
    import pandas as pd

    return pd.DataFrame(rows, columns=["range", "block", "payload"])


def _flag_bytes(hashes, bits: int) -> bytes:
    """The 40 bits after the range's own, five bytes each."""
    import numpy as np

    cut = ((hashes << np.uint64(bits)) >> np.uint64(24)).astype("<u8")
    return cut.view(np.uint8).reshape(-1, 8)[:, :5].tobytes()


def send_triggers(blocks: DataFrame, bits: int) -> DataFrame:
    """Each block's distinct trigger hashes, shortened, by range."""
    def run(batches):
        import numpy as np
        import pyarrow as pa

        for b in batches:
            for block, ids, ends, data in zip(*(b.column(k).to_pylist() for k in ("block", "ids", "ends", "data"))):
                _, ends, raw = unpack_block(ids, ends, data)
                h = np.unique(Phrases(raw, ends).trigger_hash)
                cut = cut_by_range(h, bits)
                yield pa.RecordBatch.from_arrays([pa.array([r for r, _, _ in cut], pa.int32()), pa.array([block] * len(cut), pa.int64()), pa.array([_flag_bytes(h[lo:hi], bits) for _, lo, hi in cut], pa.binary())], names=["range", "block", "payload"])

    return blocks.mapInArrow(run, SENT)


def flag_shared(pdf):
    """Within one range: a bit for each hash of each block, set where another block has it too."""
    import numpy as np

    five = [np.frombuffer(p, np.uint8).reshape(-1, 5) for p in pdf["payload"]]
    values = [np.pad(f, ((0, 0), (0, 3))).view("<u8").ravel() for f in five]
    distinct, times = np.unique(np.concatenate(values), return_counts=True)
    shared = distinct[times > 1]
    if not len(shared):
        shared = np.array([np.iinfo(np.uint64).max], np.uint64)  # beyond any 40-bit value
    out = [np.packbits(shared[np.minimum(np.searchsorted(shared, v), len(shared) - 1)] == v).tobytes() for v in values]
    return _rows(list(zip(pdf["range"], pdf["block"], out)))


def _one_block(left):
    return unpack_block(left["ids"].iloc[0], left["ends"].iloc[0], left["data"].iloc[0])


def _shared_phrases(p: Phrases, right, bits: int):
    """Mask over p's phrases: the trigger occurs in another block or in two documents of this one."""
    import numpy as np

    h, where = np.unique(p.trigger_hash, return_inverse=True)
    hit = np.zeros(len(h), bool)
    flags = dict(zip(right["range"], right["payload"]))
    for r, lo, hi in cut_by_range(h, bits):
        if r in flags:
            hit[lo:hi] = np.unpackbits(np.frombuffer(flags[r], np.uint8), count=hi - lo).astype(bool)
    low, high = np.full(len(h), np.iinfo(np.int64).max), np.full(len(h), -1)
    np.minimum.at(low, where, p.doc)
    np.maximum.at(high, where, p.doc)
    return (hit | (high > low))[where]


def _firsts(*keys):
    """Indices of the first row of each distinct key tuple but the last key, ordered by all keys."""
    import numpy as np

    order = np.lexsort(keys[::-1])
    head = np.ones(len(order), bool)
    same = np.ones(max(0, len(order) - 1), bool)
    for k in keys[:-1]:
        k = k[order]
        same &= k[1:] == k[:-1]
    head[1:] = ~same
    return order[head]


def send_phrases(bits: int):
    def run(left, right):
        import numpy as np

        if not len(left):
            return _rows([])
        ids, ends, raw = _one_block(left)
        p = Phrases(raw, ends)
        at = np.flatnonzero(_shared_phrases(p, right, bits)) if len(p.first) else np.zeros(0, np.int64)
        trigger, phrase, doc = p.trigger_hash[at], p.phrase_hash[at], ids[p.doc[at]]
        one = _firsts(trigger, phrase, doc)
        trigger, phrase, doc = trigger[one], phrase[one], doc[one]
        block = int(left["block"].iloc[0])
        return _rows([(r, block, b"".join(x[lo:hi].tobytes() for x in (trigger, phrase, doc.astype("<i8")))) for r, lo, hi in cut_by_range(trigger, bits)])

    return run


def judge_phrases(pdf):
    """Within one range: each block's phrases with their first document, and whether to ask for windows."""
    import numpy as np

    parts = [np.frombuffer(p, "<u8").reshape(3, -1) for p in pdf["payload"]]
    trigger, phrase = (np.concatenate([x[i] for x in parts]) for i in (0, 1))
    doc = np.concatenate([x[2] for x in parts]).view("<i8")
    one = _firsts(trigger, phrase, doc)
    t1, p1, d1 = trigger[one], phrase[one], doc[one]
    starts = np.flatnonzero(np.r_[True, t1[1:] != t1[:-1]])
    ask = np.repeat(np.minimum.reduceat(d1, starts) != np.maximum.reduceat(d1, starts), np.diff(np.r_[starts, len(t1)]))
    order = np.argsort(p1, kind="stable")
    p1, d1, ask = p1[order], d1[order], ask[order]
    out = []
    for r, block, part in zip(pdf["range"], pdf["block"], parts):
        at = np.searchsorted(p1, part[1])
        out.append((r, block, np.stack([part[1], d1[at].view("<u8"), ask[at].astype("<u8")]).tobytes()))
    return _rows(out)


def _verdicts(right):
    """Sorted phrase hashes, their first documents, and the ask flags, of one block's answers."""
    import numpy as np

    parts = [np.frombuffer(p, "<u8").reshape(3, -1) for p in right["payload"]]
    v = np.concatenate(parts, axis=1) if parts else np.zeros((3, 0), "<u8")
    v = v[:, np.argsort(v[0], kind="stable")]
    return v[0], v[1].view("<i8"), v[2].astype(bool)


def _occurrences(p: Phrases, ids, verdicts):
    """(indices of judged phrases, their documents' ids, first documents, ask flags)."""
    import numpy as np

    keys, first, ask = verdicts
    if not len(keys) or not len(p.first):
        z = np.zeros(0, np.int64)
        return z, z, z, z.astype(bool)
    at = np.minimum(np.searchsorted(keys, p.phrase_hash), len(keys) - 1)
    known = np.flatnonzero(keys[at] == p.phrase_hash)
    at = at[known]
    return known, ids[p.doc[known]], first[at], ask[at]


def _windows(p: Phrases, which):
    """(window offsets, index into which) of all windows of some phrases."""
    import numpy as np

    n = p.last[which] - p.first[which] + 1
    owner = np.repeat(np.arange(len(which)), n)
    inner = np.arange(len(owner)) - np.repeat(np.cumsum(n) - n, n)
    return p.first[which][owner] + inner, owner


def send_windows(bits: int):
    """Windows of asked phrases, from the document that holds the phrase first."""
    def run(left, right):
        import numpy as np

        if not len(left):
            return _rows([])
        ids, ends, raw = _one_block(left)
        p = Phrases(raw, ends)
        known, doc, first, ask = _occurrences(p, ids, _verdicts(right))
        mine = ask & (doc == first)
        at, owner = _windows(p, known[mine])
        if not len(at):
            return _rows([])
        h, d = p.hashes(at, WINDOW), doc[mine][owner]
        one = _firsts(h, d)
        h, d = h[one], d[one]
        block = int(left["block"].iloc[0])
        return _rows([(r, block, h[lo:hi].tobytes() + d[lo:hi].astype("<i8").tobytes()) for r, lo, hi in cut_by_range(h, bits)])

    return run


def judge_windows(pdf):
    """Within one range: the windows of each block that a smaller document has, with that document."""
    import numpy as np

    parts = [np.frombuffer(p, "<u8").reshape(2, -1) for p in pdf["payload"]]
    h = np.concatenate([x[0] for x in parts])
    d = np.concatenate([x[1] for x in parts]).view("<i8")
    one = _firsts(h, d)
    h1, d1 = h[one], d[one]
    out = []
    for r, block, part in zip(pdf["range"], pdf["block"], parts):
        first = d1[np.searchsorted(h1, part[0])]
        late = first < part[1].view("<i8")
        out.append((r, block, np.stack([part[0][late], first[late].view("<u8")]).tobytes()))
    return _rows(out)


def cover(p: Phrases, ids, verdicts, windows, n: int):
    """Boolean array over the block's bytes: covered by a window that a smaller document has."""
    import numpy as np

    known, doc, first, ask = _occurrences(p, ids, verdicts)
    whole = first < doc
    starts, stops = [p.first[known[whole]]], [p.last[known[whole]] + WINDOW]
    mine = ask & ~whole
    if mine.any():
        at, owner = _windows(p, known[mine])
        own = doc[mine][owner]
        distinct, where = np.unique(p.hashes(at, WINDOW), return_inverse=True)
        least = np.full(len(distinct), NULL_ID)
        np.minimum.at(least, where, own)  # first document here; the answers tell of earlier ones elsewhere
        if len(windows[0]):
            k = np.minimum(np.searchsorted(windows[0], distinct), len(windows[0]) - 1)
            least = np.where(windows[0][k] == distinct, np.minimum(least, windows[1][k]), least)
        hit = least[where] < own
        starts.append(at[hit])
        stops.append(at[hit] + WINDOW)
    step = np.bincount(np.concatenate(starts), minlength=n + 1) - np.bincount(np.concatenate(stops), minlength=n + 1)
    return np.cumsum(step)[:n] > 0


def report(left, right):
    """What stays of each document of one block."""
    import hashlib

    import numpy as np
    import pandas as pd

    columns = ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "spans"]
    if not len(left):
        return pd.DataFrame([], columns=columns)
    ids, ends, raw = _one_block(left)
    p, bits = Phrases(raw, ends), np.frombuffer(raw, np.uint8)
    w = [np.frombuffer(x, "<u8").reshape(2, -1) for x in right["payload"][right["kind"] == 1]]
    w = np.concatenate(w, axis=1) if w else np.zeros((2, 0), "<u8")
    w = w[:, np.argsort(w[0], kind="stable")]
    gone = cover(p, ids, _verdicts(right[right["kind"] == 0]), (w[0], w[1].view("<i8")), len(raw))
    out = []
    for doc, a, b in zip(ids.tolist(), [0, *ends[:-1].tolist()], ends.tolist()):
        g = gone[a:b]
        removed = int(g.sum())
        edge = np.flatnonzero(np.diff(np.r_[False, g, False].astype(np.int8))).reshape(-1, 2).tolist() if removed else []
        kept = bits[a:b][~g].tobytes() if removed else raw[a:b]
        out.append((None if doc == NULL_ID else doc, b - a, removed, len(edge), hashlib.sha256(kept).hexdigest(), [{"start": x, "end": y} for x, y in edge]))
    return pd.DataFrame(out, columns=columns).astype({"doc_id": "Int64"})


def repeated_bytes(documents: DataFrame) -> DataFrame:
    """One row per document: bytes, removed bytes, maximal removed runs, digest of what is kept, the runs."""
    blocks = write_blocks(documents)
    bits = range_bits(blocks, RANGE_BYTES)
    by = lambda df, key: df.groupBy(key)
    flags = common.written(by(send_triggers(blocks, bits), "range").applyInPandas(flag_shared, SENT), "repeat_flags")
    sent = by(blocks, "block").cogroup(by(flags, "block")).applyInPandas(send_phrases(bits), SENT)
    verdicts = common.written(by(sent, "range").applyInPandas(judge_phrases, SENT), "repeat_phrases")
    common.forget(flags)
    asked = by(blocks, "block").cogroup(by(verdicts, "block")).applyInPandas(send_windows(bits), SENT)
    windows = common.written(by(asked, "range").applyInPandas(judge_windows, SENT), "repeat_windows")
    both = verdicts.withColumn("kind", F.lit(0)).unionByName(windows.withColumn("kind", F.lit(1)))
    return by(blocks, "block").cogroup(by(both, "block")).applyInPandas(report, REPORT)


def repeat_report(documents: DataFrame) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256."""
    return repeated_bytes(documents).drop("spans")
