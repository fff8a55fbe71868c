"""Language-model scoring with a hashed maximum-entropy model and a class-factored softmax.

P(word | history) = P(class | history) * P(bucket | class, history) * P(word | bucket). Classes: the most
frequent words (and the end mark) alone, all others by a hash of their last two bytes; the words of a shared
class fall into buckets by their hash. The first two factors are log-linear models (softmax) over hashed
features of the history: for the class the previous word, the word before it alone (a skip) and both together;
for the bucket the previous word together with the class. P(word | bucket) is the smoothed share of the word's
training count, with one share for all unseen words of the bucket.

Documents are packed into blocks of coded words: each block has its distinct words' hashes and the words'
places, so texts are cut once. Counts cover every training token of the corpus and are gathered through packed
arrays (see ``blocks``). Weights start from the features' log-odds and are then moved by distributed gradient
updates: each round takes its share of the blocks; for every training token a class and a bucket are drawn from
the model (by a hash of the token's place, so every run draws alike), which makes drawn feature counts an
unbiased estimate of the expected ones; observed and drawn counts meet in a shuffle, and the driver applies one
preconditioned step. Rows of the feature tables grow with the training vocabulary up to ``MOST_BITS``, what a
worker and the driver can hold; word counts have no such bound.

Edge cases: a null or empty text is one end mark; a null id is never trained on; without training
documents every count is zero and all classes are equally likely; words of any length are hashed whole.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphkw.llm import common
from graphkw.llm.blocks import NULL_ID, cut_by_range, range_bits, release
from graphkw.llm.common import mix64
from graphkw.llm.phrases import _powers

#: Bytes of text in one block.
BLOCK_BYTES = 4 << 20
HEAD, TAIL, BUCKETS = 32, 32, 32
CLASSES = HEAD + TAIL
CELLS = TAIL * BUCKETS
#: log2 of the rows for the previous word; the other tables have a half, twice and twice as many.
LEAST_BITS, MOST_BITS = 6, 12
ROUNDS, RATE, PRIOR, START = 4, 0.3, 500.0, 0.55
LIMIT = 7.0  # of a weight's size: products of four exponentials stay within single precision
BATCH = 8192
CHUNK = 1 << 16  # counts that travel together
END = 0xE0F1D2C3B4A59687
FOLDS, HELD = 5, 1
BLOCK = "block long, size long, ids binary, counts binary, h binary, cell binary, words binary"


def word_hashes(words):
    """(hash, cell) of each of an Arrow array of distinct words; a cell is a shared class and a bucket of it."""
    import numpy as np

    n = len(words)
    if not n:
        return np.zeros(0, np.uint64), np.zeros(0, np.uint16)
    at = np.frombuffer(words.buffers()[1], np.int64, n + 1 + words.offset)[words.offset :]
    x = np.frombuffer(words.buffers()[2], np.uint8)[at[0] : at[-1]]
    at = at - at[0]
    up, down, value = _powers(len(x))
    sums = np.zeros(len(x) + 1, np.uint64)
    np.cumsum(value[x] * up[: len(x)], out=sums[1:])
    begin, stop = at[:-1], at[1:]
    h = mix64(((sums[stop] - sums[begin]) * down[begin]) ^ mix64((stop - begin).astype(np.uint64)))
    last = x[stop - 1].astype(np.uint64) * np.uint64(256) + np.where(stop - begin > 1, x[np.maximum(stop - 2, 0)], 0).astype(np.uint64)
    tail = mix64(last + np.uint64(1)) % np.uint64(TAIL)
    return h, (tail * np.uint64(BUCKETS) + mix64(h + np.uint64(7)) % np.uint64(BUCKETS)).astype(np.uint16)


def write_token_blocks(documents: DataFrame, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """Pack every document, whole, into blocks of coded words; a written table."""
    common.tuned(documents.sparkSession)

    def run(batches):
        import numpy as np
        import pyarrow as pa
        import pyarrow.compute as pc
        import zstandard
        from pyspark import TaskContext

        pack = zstandard.ZstdCompressor(level=1)
        first, seq, held, size = TaskContext.get().partitionId() << 40, 0, [], 0

        def block():
            ids, per, words = ([x[k] for x in held] for k in range(3))
            coded = pa.concat_arrays(words).dictionary_encode()
            h, cell = word_hashes(coded.dictionary)
            per = np.concatenate(per)
            at = np.insert(coded.indices.to_numpy().astype("<u4"), np.cumsum(per), len(h))  # the end mark comes after every document
            ids = np.array([NULL_ID if i is None else i for x in ids for i in x], "<i8")
            values = [ids, (per + 1).astype("<i8"), np.r_[h, np.uint64(END)].astype("<u8"), np.r_[cell, np.uint16(0)].astype("<u2")]
            return pa.RecordBatch.from_arrays([pa.array([first + seq], pa.int64()), pa.array([size], pa.int64()), *(pa.array([v.tobytes()], pa.binary()) for v in values), pa.array([pack.compress(at.tobytes())], pa.binary())], names=[x.split()[0] for x in BLOCK.split(", ")])

        for b in batches:
            col = pc.ascii_lower(b.column(1).cast(pa.large_string()))
            lengths = pc.binary_length(col).to_numpy().astype(np.int64)
            lo = 0
            while lo < len(col):
                hi = lo + max(1, int(np.searchsorted(np.cumsum(lengths[lo:]), block_bytes - size, "right")))
                lists = pc.ascii_split_whitespace(col[lo:hi])
                words, offsets = lists.flatten(), lists.offsets.to_numpy()
                solid = pc.not_equal(words, "")  # white space at an end leaves an empty word
                some = np.r_[0, np.cumsum(solid.to_numpy(zero_copy_only=False))]
                offsets = offsets - offsets[0]
                held.append((b.column(0)[lo:hi].to_pylist(), np.diff(some[offsets]), words.filter(solid)))
                size += int(lengths[lo:hi].sum())
                lo = hi
                if size >= block_bytes or lo < len(col):
                    yield block()
                    seq, held, size = seq + 1, [], 0
        if held:
            yield block()

    src = documents.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    return common.written(src.mapInArrow(run, BLOCK), "token_blocks")


class Tokens:
    """Tokens of a block: places of words, with an end mark after each document."""

    def __init__(self, ids, counts, h, cell, words):
        import zlib

        import numpy as np
        import zstandard

        self.ids, self.count = np.frombuffer(ids, "<i8"), np.frombuffer(counts, "<i8")
        self.h, self.cell = np.frombuffer(h, "<u8"), np.frombuffer(cell, "<u2").astype(np.int64)
        self.word = np.frombuffer(zstandard.ZstdDecompressor().decompress(words), "<u4").astype(np.int64)
        self.start = np.cumsum(self.count) - self.count
        fold = np.array([HELD if i == NULL_ID else zlib.crc32(str(i).encode()) % FOLDS for i in self.ids.tolist()])
        self.held = (fold == HELD) & (self.ids != NULL_ID)
        self.train = np.repeat(fold != HELD, self.count)

    def classes(self, head):
        """Class of each distinct word; head: the hashes of the single-word classes, ascending, with their classes."""
        import numpy as np

        k = HEAD + self.cell // BUCKETS
        if len(head[0]):
            at = np.minimum(np.searchsorted(head[0], self.h), len(head[0]) - 1)
            hit = head[0][at] == self.h
            k[hit] = head[1][at[hit]]
        return k

    def rows(self, k, bits: int):
        """Rows of the feature tables: previous word, skip, both; previous word with the class; and the class of each token."""
        import numpy as np

        top = lambda x, n: (mix64(x) >> np.uint64(64 - n)).astype(np.int32)
        end = len(self.h) - 1
        a, b = np.r_[end, self.word[:-1]], np.r_[end, end, self.word[:-2]][: len(self.word)]
        a[self.start] = end
        b[self.start] = end
        second = self.start[self.count > 1] + 1
        b[second] = end
        kinds = k[self.word]
        both = top(self.h[a] * np.uint64(5) + self.h[b], bits + 1)
        inside = top(self.h[a] * np.uint64(7) + kinds.astype(np.uint64), bits + 1)
        return top(self.h, bits)[a], top(self.h * np.uint64(3), bits - 1)[b], both, inside, kinds


def table_shapes(bits: int) -> list[tuple[int, int]]:
    """(rows, outcomes) of the tables: previous word, skip, both, bias; previous word with class, bias per class."""
    return [*((n, CLASSES) for n in (1 << bits, 1 << (bits - 1), 2 << bits, 1)), (2 << bits, BUCKETS), (CLASSES, BUCKETS)]


def as_tables(flat, bits: int) -> list:
    """One array per table of a vector that holds them one after another."""
    out, at = [], 0
    for rows, width in table_shapes(bits):
        out.append(flat[at : at + rows * width].reshape(rows, width))
        at += rows * width
    return out


def table_bits(words: int) -> int:
    return min(MOST_BITS, max(LEAST_BITS, words.bit_length() - 5))


def send_counts(blocks: DataFrame, bits: int) -> DataFrame:
    """Each block's distinct words with their training counts and cells, by hash range."""
    def run(batches):
        import numpy as np
        import pyarrow as pa

        for b in batches:
            for block, *x in zip(*(b.column(k).to_pylist() for k in ("block", "ids", "counts", "h", "cell", "words"))):
                t = Tokens(*x)
                order = np.argsort(t.h)
                c = np.bincount(t.word[t.train], minlength=len(t.h)).astype("<u4")[order]
                h, cell = t.h[order], t.cell[order].astype("<u2")
                cut = cut_by_range(h, bits)
                yield pa.RecordBatch.from_arrays([pa.array([r for r, _, _ in cut], pa.int32()), pa.array([block] * len(cut), pa.int64()), *(pa.array([v[lo:hi].tobytes() for _, lo, hi in cut], pa.binary()) for v in (h, c, cell))], names=["range", "block", "h", "c", "cell"])

    return blocks.mapInArrow(run, "range int, block long, h binary, c binary, cell binary")


COUNTED = "range int, block long, c binary, n long, v array<long>, m array<long>, top array<struct<h:long,c:long,cell:int>>"


def sum_counts(pdf):
    """Within one range: corpus counts for each block's words; one further row (block -1) of totals."""
    import numpy as np
    import pandas as pd

    hs = [np.frombuffer(x, "<u8") for x in pdf["h"]]
    h, first, where = np.unique(np.concatenate(hs), return_index=True, return_inverse=True)
    c = np.bincount(where, weights=np.concatenate([np.frombuffer(x, "<u4") for x in pdf["c"]]), minlength=len(h)).astype(np.int64)
    cell = np.concatenate([np.frombuffer(x, "<u2") for x in pdf["cell"]])[first]
    rows, at = [], 0
    for r, block, x in zip(pdf["range"], pdf["block"], hs):
        rows.append((r, block, c[where[at : at + len(x)]].astype("<u8").tobytes(), None, None, None, None))
        at += len(x)
    best = np.union1d(np.lexsort((h, -c))[:HEAD], np.flatnonzero(h == np.uint64(END)))  # the end mark always has a class of its own
    top = [{"h": int(h[i].astype(np.int64)), "c": int(c[i]), "cell": int(cell[i])} for i in best if c[i] > 0]
    seen = c > 0
    rows.append((int(pdf["range"].iloc[0]), -1, None, int(c.sum()), np.bincount(cell[seen], minlength=CELLS).tolist(), np.bincount(cell, weights=c, minlength=CELLS).astype(np.int64).tolist(), top))
    return pd.DataFrame(rows, columns=["range", "block", "c", "n", "v", "m", "top"])


def corpus_totals(counted: DataFrame) -> dict:
    """N, V, words and tokens of each cell without the single-word classes, the head, the tables' size."""
    import numpy as np

    t = counted.where("block = -1")
    n = t.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]
    v, m = np.zeros(CELLS), np.zeros(CELLS)
    for r in t.select(F.posexplode(F.arrays_zip("v", "m")).alias("at", "x")).groupBy("at").agg(F.sum("x.v").alias("v"), F.sum("x.m").alias("m")).collect():  # a row per cell
        v[r["at"]], m[r["at"]] = r["v"], r["m"]
    end = END - (1 << 64)
    top = t.select(F.inline("top")).orderBy(F.desc(F.col("h") == end), F.desc("c"), "h").limit(HEAD).collect()
    words = int(v.sum())
    for r in top:
        v[r["cell"]] -= 1
        m[r["cell"]] -= r["c"]
    h = np.array([r["h"] for r in top], np.int64).view(np.uint64)
    order = np.argsort(h)
    return {"n": int(n), "v": words, "cell_v": v, "cell_m": m, "head": (h[order], order.astype(np.int64)), "bits": table_bits(words)}


def exp_tables(w, bits: int) -> list:
    """Exponentials of the weights, table by table."""
    import numpy as np

    return [np.exp(t) for t in as_tables(w, bits)]


def class_weights(tables, prev, skip, both):
    """Unnormalised probabilities of the classes for a batch of histories."""
    p = tables[0][prev]
    p *= tables[1][skip]
    p *= tables[2][both]
    p *= tables[3]
    return p


def bucket_weights(tables, inside, kinds):
    p = tables[4][inside]
    p *= tables[5][kinds]
    return p


def gather(blocks: DataFrame, totals: dict, weights, part: int, parts: int):
    """(observed, drawn) feature-by-outcome counts over one share of the blocks; drawn only with weights."""
    import numpy as np

    head, bits = totals["head"], totals["bits"]
    size = sum(rows * width for rows, width in table_shapes(bits))
    shipped = blocks.sparkSession.sparkContext.broadcast(weights)

    def run(batches):
        import numpy as np
        import pyarrow as pa
        import zstandard

        tables = None if shipped.value is None else exp_tables(shipped.value, bits)
        seen, drawn, any_ = np.zeros(size, np.int64), np.zeros(size, np.int64), False
        into = {"seen": as_tables(seen, bits), "drawn": as_tables(drawn, bits)}

        def add(name, table, rows, outcome):
            t = into[name][table]
            t += np.bincount(rows * t.shape[1] + outcome, minlength=t.size).reshape(t.shape)

        def draw(p, place):
            u = (mix64(place) >> np.uint64(40)).astype(np.float32) * np.float32(2.0**-24)
            np.cumsum(p, axis=1, out=p)
            return np.minimum((p < (u * p[:, -1])[:, None]).sum(1), p.shape[1] - 1)

        for b in batches:
            for block, *x in zip(*(b.column(k).to_pylist() for k in ("block", "ids", "counts", "h", "cell", "words"))):
                t = Tokens(*x)
                use = np.flatnonzero(t.train)
                if not len(use):
                    continue
                any_ = True
                prev, skip, both, inside, kinds = (r[use] for r in t.rows(t.classes(head), bits))
                shared = np.flatnonzero(kinds >= HEAD)
                bucket = t.cell[t.word[use[shared]]] % BUCKETS
                for table, rows in ((0, prev), (1, skip), (2, both), (3, np.zeros(len(use), np.int64))):
                    add("seen", table, rows, kinds)
                for table, rows in ((4, inside[shared]), (5, kinds[shared])):
                    add("seen", table, rows, bucket)
                if tables is None:
                    continue
                place = (np.uint64(block) << np.uint64(24)) + use.astype(np.uint64)
                k, j = np.empty(len(use), np.int64), np.empty(len(shared), np.int64)
                for lo in range(0, len(use), BATCH):
                    s = slice(lo, lo + BATCH)
                    k[s] = draw(class_weights(tables, prev[s], skip[s], both[s]), place[s])
                for lo in range(0, len(shared), BATCH):
                    s = shared[lo : lo + BATCH]
                    j[lo : lo + BATCH] = draw(bucket_weights(tables, inside[s], kinds[s]), ~place[s])
                for table, rows in ((0, prev), (1, skip), (2, both), (3, np.zeros(len(use), np.int64))):
                    add("drawn", table, rows, k)
                for table, rows in ((4, inside[shared]), (5, kinds[shared])):
                    add("drawn", table, rows, j)
        if any_:
            pack = zstandard.ZstdCompressor(level=1)
            for lo in range(0, size, CHUNK):
                yield pa.RecordBatch.from_arrays([pa.array([lo], pa.int64()), *(pa.array([pack.compress(v[lo : lo + CHUNK].astype("<i8").tobytes())], pa.binary()) for v in (seen, drawn))], names=["lo", "seen", "drawn"])

    def add_up(pdf):
        import numpy as np
        import pandas as pd
        import zstandard

        open_ = zstandard.ZstdDecompressor().decompress
        total = [sum(np.frombuffer(open_(x), "<i8") for x in pdf[c]) for c in ("seen", "drawn")]
        return pd.DataFrame([(int(pdf["lo"].iloc[0]), *(np.asarray(x).tobytes() for x in total))], columns=["lo", "seen", "drawn"])

    share = blocks.where(F.pmod(F.xxhash64("block"), F.lit(parts)) == part) if parts > 1 else blocks
    form = "lo long, seen binary, drawn binary"
    got = share.select("block", "ids", "counts", "h", "cell", "words").mapInArrow(run, form).groupBy("lo").applyInPandas(add_up, form).collect()  # the tables' size
    out = [np.zeros(size), np.zeros(size)]
    for r in got:
        for x, name in zip(out, ("seen", "drawn")):
            x[r["lo"] : r["lo"] + CHUNK] = np.frombuffer(r[name], "<i8")
    shipped.unpersist()
    return out


def train(blocks: DataFrame, totals: dict, rounds: int = ROUNDS):
    """The weights of all tables, one vector (see ``as_tables``), float32."""
    import numpy as np

    bits = totals["bits"]
    seen = as_tables(gather(blocks, totals, None, 0, 1)[0], bits)
    # Outcomes' shares: of classes in the corpus, of buckets in all shared classes and in their own class.
    even = lambda c: (c + 0.5) / (c + 0.5).sum(-1, keepdims=True)
    bias, inside = even(seen[3]), even(seen[5])
    share = [bias, bias, bias, bias, even(seen[5].sum(0, keepdims=True)), inside]
    w = [START * np.log((c + PRIOR * q) / (c.sum(1, keepdims=True) + PRIOR) / q) for c, q in zip(seen, share)]
    w[3], w[5] = np.log(bias / bias.max()), np.log(inside / inside.max(1, keepdims=True))
    flat = np.clip(np.concatenate([x.ravel() for x in w]), -LIMIT, LIMIT)
    prior = np.concatenate([np.broadcast_to(PRIOR * q, c.shape).ravel() for c, q in zip(seen, share)])
    for r in range(rounds):
        release(blocks.sparkSession)
        observed, drawn = gather(blocks, totals, flat.astype(np.float32), r, rounds)
        if not observed.any():
            continue
        scale = as_tables(observed, bits)[3].sum() / max(1.0, seen[3].sum())
        step = (observed - drawn) / (0.5 * (observed + drawn) + prior * scale + 1e-9)
        flat = np.clip(flat + RATE * np.clip(step, -1.5, 1.5), -LIMIT, LIMIT)
    return flat.astype(np.float32)


def token_scores(t: Tokens, counts, totals: dict, tables):
    """(base, model) log10 probabilities of a block's tokens; counts are of its distinct words."""
    import numpy as np

    k = t.classes(totals["head"])
    base = np.log10((counts + 0.5) / (totals["n"] + 0.5 * (totals["v"] + 1)))
    share = np.where(k < HEAD, 0.0, np.log10((counts + 0.5) / (totals["cell_m"][t.cell] + 0.5 * (totals["cell_v"][t.cell] + 1))))
    prev, skip, both, inside, kinds = t.rows(k, totals["bits"])
    out = share[t.word]
    for lo in range(0, len(kinds), BATCH):
        s = slice(lo, lo + BATCH)
        p = class_weights(tables, prev[s], skip[s], both[s])
        out[s] += np.log10(p[np.arange(len(p)), kinds[s]] / p.sum(1))
    shared = np.flatnonzero(kinds >= HEAD)
    for lo in range(0, len(shared), BATCH):
        s = shared[lo : lo + BATCH]
        p = bucket_weights(tables, inside[s], kinds[s])
        out[s] += np.log10(p[np.arange(len(p)), t.cell[t.word[s]] % BUCKETS] / p.sum(1))
    return base[t.word], out


SCORED = "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double"


def score_blocks(blocks: DataFrame, counted: DataFrame, totals: dict, weights, bits: int) -> DataFrame:
    shipped = blocks.sparkSession.sparkContext.broadcast(weights)

    def run(left, right):
        import numpy as np
        import pandas as pd

        if not len(left):
            return pd.DataFrame([], columns=[x.split()[0] for x in SCORED.split(", ")])
        t = Tokens(*(left[c].iloc[0] for c in ("ids", "counts", "h", "cell", "words")))
        order = np.argsort(t.h)
        counts, got = np.zeros(len(t.h), np.int64), dict(zip(right["range"], right["c"]))
        for r, lo, hi in cut_by_range(t.h[order], bits):
            counts[order[lo:hi]] = np.frombuffer(got[r], "<u8")
        base, model = token_scores(t, counts, totals, exp_tables(shipped.value, totals["bits"]))
        per = lambda x: np.add.reduceat(x, t.start)
        return pd.DataFrame({"doc_id": [None if i == NULL_ID else i for i in t.ids.tolist()], "held_out": t.held, "n_tokens": t.count, "n_known": per((counts > 0).astype(np.int64)[t.word]), "train_tokens": totals["n"], "base_score": per(base), "score": per(model)}).astype({"doc_id": "Int64"})

    return blocks.groupBy("block").cogroup(counted.groupBy("block")).applyInPandas(run, SCORED)


def fitted(documents: DataFrame, block_bytes: int = BLOCK_BYTES):
    """(blocks, counts, totals, weights, range bits) of a model learnt from the training documents."""
    spark = documents.sparkSession
    blocks = write_token_blocks(documents, block_bytes)
    bits = range_bits(blocks)
    counted = common.written(send_counts(blocks, bits).groupBy("range").applyInPandas(sum_counts, COUNTED), "token_counts")
    release(spark)
    totals = corpus_totals(counted)
    weights = train(blocks, totals)
    release(spark)
    return blocks, counted, totals, weights, bits


def language_model_report(documents: DataFrame) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score."""
    blocks, counted, totals, weights, bits = fitted(documents)
    return score_blocks(blocks, counted.where("block >= 0").select("range", "block", "c"), totals, weights, bits)
