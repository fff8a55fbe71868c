"""Token ids in a binary format with random access to short documents.

A shard is one self-contained binary image: header, per-document index (id, ids before it inside the
shard, length, crc32, frame offset) and one zstandard frame per document, all compressed with one
shared dictionary trained on serialized id arrays (little-endian unsigned 32-bit). The header carries
the dictionary's SHA-256, so a reader refuses a wrong dictionary. Shards hold ascending, disjoint
ranges of document ids; the manifest has each shard's first global position. Shards are rows of a
Parquet table in the shared folder, so any Hadoop file system can hold them.

Layout of a shard (little-endian): 4 bytes ``GKT1``; 32 bytes dictionary hash; u32 documents; then
per document i64 doc_id, u64 start within the shard, u32 tokens, u32 crc32, u64 frame offset from the
image's beginning; a last u64 holds the image's length; then the frames. The dictionary is a row of the
same table, so the files alone suffice to read every document.

Edge cases: a null or empty text is the end id alone; rows with a null doc_id come first; repeated
ids keep one entry each; an empty table gives no shard and an empty result.
"""

from __future__ import annotations

import struct

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from graphkw.llm import common
from graphkw.llm.common import worker_cache
from graphkw.llm.tokens import CACHE_PIECES, _byte_alphabet, default_vocabulary

MAGIC = b"GKT1"
END_ID = 2
DICT_BYTES = 65536
#: The dictionary is trained on at most so many documents, those with the least id hashes.
DICT_DOCS = 1000
#: Bytes of serialized ids that one document gives to the dictionary's training.
DICT_SAMPLE = 16384
#: The bucket of the row that holds the dictionary itself, in the same table as the shards.
DICT_BUCKET = -1
LEVEL = 3
#: Documents in one range bucket, and the size at which a bucket's shard is closed and a new one begun.
SHARD_DOCS = 4000
SHARD_BYTES = 8 << 20
NULL_ID = -(1 << 63)
#: Pieces that the library encodes as one text.
JOINED = 256
# Fixed: Unicode's white space, and texts that cannot be cut at every space; the ASCII signs.
SPACE = r"[\x09-\x0d\x20\x{85}\x{a0}\x{1680}\x{2000}-\x{200a}\x{2028}\x{2029}\x{202f}\x{205f}\x{3000}]"
ODD = f"{SPACE}{SPACE}|^{SPACE}|{SPACE}$"
SIGNS = "!\"#$%&'()*+,-./:;<=>?@[\\]^_`{|}~"
SHARD = "bucket int, part int, first_doc long, n_docs long, n_tokens long, image binary"
HEAD, ENTRY = "<4s32sI", "<qQIIQ"
HEAD_BYTES, ENTRY_BYTES = struct.calcsize(HEAD), struct.calcsize(ENTRY)


class PieceEncoder:
    """Ids of texts as little-endian bytes; the library encodes each distinct piece once while it is remembered."""

    def __init__(self, path: str):
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        import numpy as np
        import pyarrow as pa
        import regex
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        self.special = [t.content for t in self.library.get_added_tokens_decoder().values()]
        self.cut = regex.compile(r"(?<=\S) (?=\S)")
        # The cache: words, their ids one after another, ids per word, the turn of last use.
        self.words, self.ids = pa.array([], pa.large_string()), np.zeros(0, "<u4")
        self.size, self.used, self.turn = np.zeros(0, np.int64), np.zeros(0, np.int64), 0
        # Bytes that each id stands for; 0 where the vocabulary does not say.
        back, vocabulary = _byte_alphabet(), self.library.get_vocab()
        self.size_of = np.zeros(max(vocabulary.values()) + 1, np.int64)
        for token, at in vocabulary.items():
            self.size_of[at] = len(token) if token not in self.special and all(c in back for c in token) else 0

    def whole(self, texts: list[str]) -> list[bytes]:
        import numpy as np

        return [np.array(e.ids, "<u4").tobytes() for e in self.library.encode_batch_fast(texts, add_special_tokens=False)]

    def learn(self, words):
        """Ids of words (an Arrow array) that follow a space: (all ids, ids per word).

        Few calls: words are joined by their spaces, and the ids cut again where the tokens' bytes end.
        """
        import numpy as np
        import pyarrow as pa
        import pyarrow.compute as pc

        edges = np.r_[np.arange(0, len(words), JOINED), len(words)].astype(np.int64)
        joined = pc.binary_join(pa.ListArray.from_arrays(pa.array(edges, pa.int32()), words), pa.scalar(" ", pa.large_string()))
        want = pc.binary_length(words).to_numpy().astype(np.int64) + 1
        ids, sizes = [], []
        encoded = self.library.encode_batch_fast([" " + x for x in joined.to_pylist()], add_special_tokens=False)
        for lo, hi, e in zip(edges.tolist(), edges[1:].tolist(), encoded):
            got = np.array(e.ids, "<u4")
            length = self.size_of[got]
            goal, ends = np.cumsum(want[lo:hi]), np.cumsum(length)
            cut = np.searchsorted(ends, goal)
            if not (len(ends) and ends[-1] == goal[-1] and (length > 0).all() and (ends[cut] == goal).all()):  # a token of unknown length
                single = [np.frombuffer(r, "<u4") for r in self.whole([" " + w for w in words[lo:hi].to_pylist()])]
                got, cut = np.concatenate(single), np.cumsum([len(x) for x in single]) - 1
            ids.append(got)
            sizes.append(np.diff(cut, prepend=-1))
        return np.concatenate(ids), np.concatenate(sizes)

    def known(self, words):
        """Places of words (a distinct Arrow array) in the cache, which learns those it lacks and forgets old ones."""
        import numpy as np
        import pyarrow as pa
        import pyarrow.compute as pc

        self.turn += 1
        if len(self.words) > CACHE_PIECES // 2:
            keep = np.sort(np.argsort(-self.used, kind="stable")[: CACHE_PIECES // 8])
            begin = np.cumsum(self.size) - self.size
            self.ids = np.concatenate([self.ids[b : b + n] for b, n in zip(begin[keep].tolist(), self.size[keep].tolist())])
            self.words, self.size, self.used = self.words.take(pa.array(keep)), self.size[keep], self.used[keep]
        at = pc.index_in(words, value_set=self.words)
        fresh = pc.is_null(at)
        new = words.filter(fresh)
        place = pc.fill_null(at, 0).to_numpy().astype(np.int64)
        if len(new):
            ids, size = self.learn(new)
            place[fresh.to_numpy(zero_copy_only=False)] = len(self.words) + np.arange(len(new))
            self.words = pa.concat_arrays([self.words, new])
            self.ids, self.size, self.used = np.concatenate([self.ids, ids]), np.concatenate([self.size, size]), np.concatenate([self.used, np.zeros(len(new), np.int64)])
        self.used[place] = self.turn
        return place

    def encode(self, texts) -> list[bytes]:
        """Ids of whole texts. Arrow cuts them and finds the distinct pieces; numpy lays the ids out.

        A piece is cut once more between a letter or digit and the ASCII signs it ends in: tokens never span that.
        """
        import numpy as np
        import pyarrow as pa
        import pyarrow.compute as pc

        col = (texts if isinstance(texts, pa.Array) else pa.array(texts, pa.large_string())).cast(pa.large_string())
        if not len(col):
            return []
        odd, special = pc.match_substring_regex(col, ODD), pa.array([False] * len(col))
        for mark in self.special:
            special = pc.or_(special, pc.match_substring(col, mark))
        lists = pc.split_pattern(pc.if_else(pc.or_(odd, special), "", col), " ")
        start = lists.offsets.to_numpy()
        start, stop = start[:-1] + 1, start[1:].copy()  # the first piece follows no space
        heads, extra, base = pc.list_element(lists, 0).to_pylist(), [], len(lists.values)
        for i in np.flatnonzero(pc.or_(odd, special).to_numpy(zero_copy_only=False)):
            x = col[i].as_py()
            heads[i], *rest = [x] if special[i].as_py() else self.cut.split(x)
            start[i] = base + len(extra)
            extra += rest
            stop[i] = base + len(extra)
        first = self.whole(heads)
        coded = pa.concat_arrays([lists.values, pa.array(extra, pa.large_string())]).dictionary_encode()
        pieces = coded.dictionary
        core = pc.utf8_rtrim(pieces, characters=SIGNS)
        parts = pc.match_substring_regex(core, r"[\p{L}\p{N}]$")
        cores = pc.if_else(parts, core, pieces).dictionary_encode()
        signs = pc.if_else(parts, pc.replace_substring_regex(pieces, r"(?s)^.*[\p{L}\p{N}]", ""), "").dictionary_encode()
        place = self.known(cores.dictionary)
        tails = [np.frombuffer(r, "<u4") for r in self.whole(signs.dictionary.to_pylist())]
        # A table of all cached words and this batch's tails; every piece is a word and a tail of it.
        ids = np.concatenate([self.ids, *tails])
        size = np.r_[self.size, [len(t) for t in tails]].astype(np.int64)
        begin = np.cumsum(size) - size
        two = np.stack([place[cores.indices.to_numpy()], len(self.size) + signs.indices.to_numpy()], 1)[coded.indices.to_numpy()].ravel()
        size, begin = size[two], begin[two]
        ends = np.r_[0, np.cumsum(size)]
        raw = ids[np.arange(ends[-1]) + np.repeat(begin - ends[:-1], size)].tobytes()
        return [h + raw[a:b] for h, a, b in zip(first, (ends[2 * start] * 4).tolist(), (ends[2 * stop] * 4).tolist())]


def encoder(path: str) -> PieceEncoder:
    return worker_cache(f"ids:{path}", lambda: PieceEncoder(path))


def train_dictionary(documents: DataFrame, vocabulary: str, docs: int = DICT_DOCS, sample_bytes: int = DICT_SAMPLE) -> bytes:
    """A zstandard dictionary from the beginnings of a bounded sample of documents; empty where there are too few.

    At most 2 * docs beginnings (repeated ids) of ``sample_bytes`` each come to the driver.
    """
    import zstandard

    ids = [r[0] for r in documents.select("doc_id").where("doc_id is not null").orderBy(F.xxhash64("doc_id"), "doc_id").limit(docs).collect()]
    if not ids:
        return b""

    def begin(batches):
        import pyarrow as pa

        for b in batches:
            yield pa.RecordBatch.from_arrays([pa.array([r[:sample_bytes] for r in encoder(vocabulary).encode(b.column(0))], pa.binary())], names=["raw"])

    some = documents.where(F.col("doc_id").isin(ids)).select(F.coalesce("text", F.lit("")).alias("text")).limit(2 * docs)
    raw = [r[0] for r in some.mapInArrow(begin, "raw binary").collect()]
    try:
        return zstandard.train_dictionary(DICT_BYTES, [r for r in raw if len(r) >= 8]).as_bytes()
    except zstandard.ZstdError:  # too little to train on
        return b""


def _dictionary(raw: bytes):
    import zstandard

    return {"dict_data": zstandard.ZstdCompressionDict(raw)} if raw else {}


def pack_shard(rows: list[tuple[int, int, int, bytes]], dictionary: bytes) -> bytes:
    """rows: (doc_id, tokens, crc32, frame) in ascending order of doc_id."""
    import hashlib

    at = HEAD_BYTES + ENTRY_BYTES * len(rows) + 8
    out, start = [struct.pack(HEAD, MAGIC, hashlib.sha256(dictionary).digest(), len(rows))], 0
    for doc, n, crc, frame in rows:
        out.append(struct.pack(ENTRY, doc, start, n, crc, at))
        at += len(frame)
        start += n
    return b"".join([*out, struct.pack("<Q", at), *(r[3] for r in rows)])


class ShardReader:
    """Random access into one shard image."""

    def __init__(self, image: bytes, dictionary: bytes):
        import hashlib

        import zstandard

        magic, digest, self.n = struct.unpack_from(HEAD, image)
        if magic != MAGIC or digest != hashlib.sha256(dictionary).digest():
            raise ValueError("not a shard of this dictionary")
        self.image = image
        self.unpacker = zstandard.ZstdDecompressor(**_dictionary(dictionary))

    def entry(self, i: int) -> tuple[int, int, int, int, int]:
        return struct.unpack_from(ENTRY, self.image, HEAD_BYTES + i * ENTRY_BYTES)

    def raw(self, i: int) -> bytes:
        at = self.entry(i)[4]
        # The next entry's offset, or after the last entry the image's length.
        end = self.entry(i + 1)[4] if i + 1 < self.n else struct.unpack_from("<Q", self.image, HEAD_BYTES + self.n * ENTRY_BYTES)[0]
        return self.unpacker.decompress(self.image[at:end])

    def find(self, doc_id: int) -> int:
        """Position of a document by binary search; -1 if it is not here."""
        lo, hi = 0, self.n
        while lo < hi:
            mid = (lo + hi) // 2
            if self.entry(mid)[0] < doc_id:
                lo = mid + 1
            else:
                hi = mid
        return lo if lo < self.n and self.entry(lo)[0] == doc_id else -1


def id_buckets(documents: DataFrame, rows_per_bucket: int = SHARD_DOCS, most: int = 20000) -> list[int]:
    """Ascending cut points of doc_id, about ``rows_per_bucket`` rows apart; reads the id column alone."""
    n = documents.count()
    parts = min(most, n // rows_per_bucket + 1)
    if parts < 2:
        return []
    cuts = documents.select(F.percentile_approx("doc_id", [i / parts for i in range(1, parts)], 10 * parts).alias("c")).first()["c"]
    return sorted(set(cuts or []))


def write_token_ids(documents: DataFrame, vocabulary: str | None = None, end_id: int = END_ID) -> DataFrame:
    """Write all documents as shards; returns the written table, which is all that a reader needs.

    bucket, part, first_doc, n_docs, n_tokens, image; one row per shard and one (``DICT_BUCKET``) whose image is the
    dictionary, in the shared folder.
    """
    common.tuned(documents.sparkSession)
    path = vocabulary or default_vocabulary()
    dictionary = train_dictionary(documents, path)
    cuts = id_buckets(documents)

    def encode(batches):
        import bisect
        import zlib

        import pyarrow as pa
        import zstandard

        enc, zip_ = encoder(path), zstandard.ZstdCompressor(level=LEVEL, **_dictionary(dictionary))
        end = end_id.to_bytes(4, "little")
        for b in batches:
            docs = [NULL_ID if d is None else d for d in b.column(0).to_pylist()]
            raw = [r + end for r in enc.encode(b.column(1))]
            yield pa.RecordBatch.from_arrays([
                pa.array([bisect.bisect_right(cuts, d) for d in docs], pa.int32()), pa.array(docs, pa.int64()), pa.array([len(r) // 4 for r in raw], pa.int64()),
                pa.array([zlib.crc32(r) for r in raw], pa.int64()), pa.array([zip_.compress(r) for r in raw], pa.binary()),
            ], names=["bucket", "doc_id", "n_tokens", "crc", "frame"])

    def shard(batches):
        import pyarrow as pa

        def emit(bucket, part, rows):
            return pa.RecordBatch.from_arrays([pa.array([bucket], pa.int32()), pa.array([part], pa.int32()), pa.array([rows[0][0]], pa.int64()), pa.array([len(rows)], pa.int64()), pa.array([sum(r[1] for r in rows)], pa.int64()), pa.array([pack_shard(rows, dictionary)], pa.binary())], names=["bucket", "part", "first_doc", "n_docs", "n_tokens", "image"])

        now, part, rows, size = None, 0, [], 0
        for b in batches:
            for bucket, *row in zip(*(c.to_pylist() for c in b.columns)):
                if rows and (bucket != now or size + len(row[3]) > SHARD_BYTES):
                    yield emit(now, part, rows)
                    part, rows, size = part + 1 if bucket == now else 0, [], 0
                now = bucket
                rows.append(tuple(row))
                size += len(row[3])
        if rows:
            yield emit(now, part, rows)

    src = documents.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    frames = src.mapInArrow(encode, "bucket int, doc_id long, n_tokens long, crc long, frame binary")
    ordered = frames.repartition("bucket").sortWithinPartitions("bucket", "doc_id")
    shards = ordered.mapInArrow(shard, SHARD)
    one = documents.sparkSession.createDataFrame([(DICT_BUCKET, 0, None, 0, 0, bytearray(dictionary))], SHARD)
    return common.written(shards.unionByName(one), "token_shards")


def dictionary_of(shards: DataFrame) -> bytes:
    """The dictionary that a table of shards holds."""
    return bytes(shards.where(F.col("bucket") == DICT_BUCKET).first()["image"])


def manifest(shards: DataFrame) -> DataFrame:
    """bucket, part, base: ids of all shards before each. Two levels: sums per thousand buckets, then within."""
    index = shards.where(F.col("bucket") >= 0).select("bucket", "part", "n_tokens", (F.col("bucket") / 1000).cast("int").alias("section"))
    sums = index.groupBy("section").agg(F.sum("n_tokens").alias("n"))
    before = sums.select("section", (F.sum("n").over(Window.orderBy("section")) - F.col("n")).alias("section_base"))
    inside = F.sum("n_tokens").over(Window.partitionBy("section").orderBy("bucket", "part")) - F.col("n_tokens")
    return index.withColumn("inside", inside).join(before, "section").select("bucket", "part", (F.col("inside") + F.col("section_base")).alias("base"))


def read_token_ids(shards: DataFrame) -> DataFrame:
    """bucket, part, doc_id, inside, n_tokens, ids (binary, little-endian unsigned 32-bit) of every document."""
    dictionary = dictionary_of(shards)

    def run(batches):
        import pyarrow as pa

        for b in batches:
            for bucket, part, image in zip(*(c.to_pylist() for c in b.columns)):
                r = ShardReader(image, dictionary)
                for lo in range(0, r.n, 500):
                    es = [r.entry(i) for i in range(lo, min(lo + 500, r.n))]
                    yield pa.RecordBatch.from_arrays([pa.array([bucket] * len(es), pa.int32()), pa.array([part] * len(es), pa.int32()), pa.array([None if e[0] == NULL_ID else e[0] for e in es], pa.int64()), pa.array([e[1] for e in es], pa.int64()), pa.array([e[2] for e in es], pa.int64()), pa.array([r.raw(lo + k) for k in range(len(es))], pa.binary())], names=["bucket", "part", "doc_id", "inside", "n_tokens", "ids"])

    return shards.where(F.col("bucket") >= 0).select("bucket", "part", "image").mapInArrow(run, "bucket int, part int, doc_id long, inside long, n_tokens long, ids binary")


#: Shards up to which the manifest is broadcast; more are joined by shuffle.
BROADCAST_SHARDS = 50_000


def with_start(rows: DataFrame, shards: DataFrame) -> DataFrame:
    """Replace shard-local positions by global ones: ``start`` is the ids of all documents before."""
    placed = manifest(shards)
    if shards.select("bucket").count() <= BROADCAST_SHARDS:
        placed = F.broadcast(placed)
    out = rows.join(placed, ["bucket", "part"]).withColumn("start", F.col("inside") + F.col("base"))
    return out.drop("bucket", "part", "inside", "base")


def token_id_report(documents: DataFrame, vocabulary: str | None = None) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32: written as shards, then read back from them."""
    shards = write_token_ids(documents, vocabulary)
    rows = read_token_ids(shards).select("bucket", "part", "doc_id", "inside", "n_tokens", F.crc32("ids").alias("ids_crc32"))
    return with_start(rows, shards).select("doc_id", "start", "n_tokens", "ids_crc32")
