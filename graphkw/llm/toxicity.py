"""Toxicity: a subsequence string-kernel support vector machine with Nystroem landmarks.

The kernel of two words is the gap-weighted subsequence kernel: every common subsequence of three
letters counts, decayed by the length it spans in either word, so inserted and dropped letters cost
little. A document is the bag of its words; its kernel with a landmark word is the best of its words'
kernels (values under ``CUT``, and strings holding too few of a landmark's neighbouring letters near each
other, count as zero). A greatest value over words is no positive semidefinite kernel between documents;
it is a feature map over landmarks, and only the landmarks' own kernel matrix is inverted. Those values pass through the Nystroem map (landmark kernel to the power -1/2) into a linear SVM with squared
hinge loss; a logistic link turns margins into scores.

Training reads a bounded sample of labelled documents (``SAMPLE`` per label, least id hashes); scoring
reads every whole text. Words are white-space tokens without their non-letters, letter runs inside
tokens, and runs of spaced single letters; each stands for its beginnings of five and twelve letters and
for windows of those lengths over all its letters, however long it is. Landmarks are beginnings, and
windows of words that the longer beginning does not hold.

Edge cases: null and empty texts score as documents without words; labels that are null are not used,
of repeated labels the largest counts; without both labels every score is 0.0.
"""

from __future__ import annotations

import re
import string

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphkw.llm import common
from graphkw.llm.common import worker_cache

#: Labelled documents of each label that training may read.
SAMPLE = 6000
LANDMARKS, BACKGROUND = 120, 8
LENGTH, DECAY = 3, 0.6
#: Letters of a word that its strings hold: the stem a word begins with, and nearly all words whole.
HEADS = (5, 12)
#: Letters from one window of such a length to the next; the windows cover the whole word.
STEPS = (1, 4)
CUT = 0.55
#: A string that holds a smaller share of a landmark's neighbouring letters within ``REACH`` letters counts as zero.
SHARED, REACH = 0.6, 3
#: What a token sheds at both ends before its letters are looked at.
EDGE = string.punctuation + string.digits
#: The normalised kernel is raised to this power (still a kernel), so that near misses weigh little.
POWER = 4
#: A landmark this near to one already chosen is passed over.
TOO_NEAR = 0.92
THRESHOLD = 0.7
KNOWN_PIECES = 400_000
#: Pairs of strings whose kernels are computed together.
PAIRS = 8192


def words_of(text: str) -> set[str]:
    """White-space tokens, lower-cased, and joined runs of spaced single letters."""
    low = text.lower()
    return set(low.split()).union(m.replace(" ", "") for m in re.findall(r"(?<!\S)(?:[^\W\d_] ){3,}[^\W\d_](?!\S)", low))


def letters_of(piece: str, inner: int = 0) -> list[str]:
    """The letter strings a token stands for: of each letter run its beginnings of ``HEADS`` letters and, if it
    has more than ``inner`` letters, all windows of those lengths that start every ``STEPS`` letters, each marked by
    ``^`` so that a word counts alike wherever it begins.
    """
    out = []
    for r in runs_of(piece):
        out += ["^" + r[:n] for n in HEADS if n == HEADS[0] or len(r) > HEADS[0]]
        if len(r) > inner:
            out += ["^" + r[i : i + n] for n, step in zip(HEADS, STEPS) for i in range(step, len(r) - n + step, step)]
    return [r for r in dict.fromkeys(out) if len(r) > LENGTH]


def runs_of(piece: str) -> list[str]:
    """The letter runs of a token, and their join if there are several."""
    core = piece.strip(EDGE)
    if core.isalpha():
        return [core]
    runs = re.findall(r"[^\W\d_]+", core)
    return [*runs, "".join(runs)] if len(runs) > 1 else runs


def codes(words: list[str]):
    """numpy (n, longest) code points, zero-padded."""
    import numpy as np

    width = max(map(len, words), default=1) or 1
    return np.array(words, dtype=f"U{width}").view(np.uint32).reshape(len(words), width)


def window_spans(lengths):
    """(word, start, stop) arrays of the strings that ``letters_of`` names, of words with these lengths."""
    import numpy as np

    lengths = np.asarray(lengths)
    out = []
    for n, step in zip(HEADS, STEPS):
        first = np.flatnonzero((lengths >= LENGTH) & ((lengths > HEADS[0]) | (n == HEADS[0])))
        more = np.maximum(0, -(-(lengths[first] - n) // step))  # windows after the beginning
        word = np.repeat(first, more + 1)
        at = (np.arange(len(word)) - np.repeat(np.cumsum(more + 1) - more - 1, more + 1)) * step
        out.append((word, at, np.minimum(at + n, lengths[word])))
    word, start, stop = (np.concatenate(x) for x in zip(*out))
    keep = stop - start >= LENGTH
    return word[keep], start[keep], stop[keep]


def pair_masks(c, reach: int):
    """numpy (n, 4) uint64: a set of 256 hashed pairs of letters at most ``reach`` apart; ``^`` makes none."""
    import numpy as np

    out = np.zeros((len(c), 4), np.uint64)
    live = (c > 0) & (c != ord("^"))
    for d in range(1, reach + 1):
        if c.shape[1] <= d:
            break
        h = (c[:, :-d].astype(np.uint32) * np.uint32(0x9E3779B1) + c[:, d:].astype(np.uint32) * np.uint32(0x85EBCA77)) >> np.uint32(24)
        bit = np.where(live[:, :-d] & live[:, d:], np.uint64(1) << (h & np.uint32(63)).astype(np.uint64), np.uint64(0))
        for q in range(4):
            out[:, q] |= np.bitwise_or.reduce(np.where(h >> np.uint32(6) == q, bit, np.uint64(0)), axis=1)
    return out


def raw_kernel(s, t):
    """Gap-weighted count of common subsequences of three letters; s (n, a) and t (n or 1, b) are code points."""
    import numpy as np

    s, t = np.ascontiguousarray(s.T), np.ascontiguousarray(np.where(t == 0, np.uint32(0xFFFFFFFF), t).T)
    n, width, decay, square = s.shape[1], len(t), np.float32(DECAY), np.float32(DECAY**2)
    # one[j], two[j]: weight of the one- and two-letter matches within s so far and t[:j], gaps up to both ends counted.
    one, two = np.zeros((width + 1, n), np.float32), np.zeros((width + 1, n), np.float32)
    total = np.zeros(n, np.float32)
    for letter in s:
        hit = (t == letter).astype(np.float32) * square
        run_one, run_two = np.zeros(n, np.float32), np.zeros(n, np.float32)
        for j in range(width):
            h = hit[j]
            total += h * two[j]
            new_two, new_one = run_two * decay, run_one * decay
            new_two += h * one[j]
            new_one += h
            # Rows j are read before they move on: this letter's matches extend those of earlier letters only.
            two[j] *= decay
            two[j] += run_two
            one[j] *= decay
            one[j] += run_one
            run_one, run_two = new_one, new_two
        two[width] = two[width] * decay + run_two
        one[width] = one[width] * decay + run_one
    return total


class Kernel:
    """Normalised kernel of any words with fixed landmarks."""

    def __init__(self, landmarks: list[str]):
        import numpy as np

        self.landmarks = landmarks
        self.table = np.zeros((len(landmarks), HEADS[1] + 1), np.uint32)
        for row, w in zip(self.table, landmarks):
            row[: len(w)] = codes([w])[0]
        self.slim = np.array([len(w) <= HEADS[0] + 1 for w in landmarks], bool)
        self.self_ = raw_kernel(self.table, self.table)
        self.masks = pair_masks(self.table, 1)
        self.least = np.ceil(SHARED * np.bitwise_count(self.masks).sum(1)).astype(np.int64)

    def _sharing(self, masks, k: int):
        import numpy as np

        both = np.zeros(len(masks), np.uint8)
        for q in range(4):
            if self.masks[k, q]:
                both += np.bitwise_count(masks[:, q] & self.masks[k, q])
        return np.flatnonzero(both >= self.least[k])

    def hits(self, words: list[str]) -> dict[str, list[tuple[int, float]]]:
        """word -> [(landmark, best kernel over the word's strings)] for kernels of ``CUT`` or more."""
        out: dict[str, list[tuple[int, float]]] = {}
        words = sorted(words, key=len)  # words of like length share a padded array; a very long one has its own
        lo = 0
        while lo < len(words):
            size = max(1, min(20000, (1 << 20) // max(16, len(words[min(lo + 20000, len(words)) - 1]))))
            self._hits(words[lo : lo + size], out)
            lo += size
        return out

    def _hits(self, words: list[str], out: dict) -> None:
        import numpy as np

        c = codes(words)
        whole = pair_masks(c, REACH)
        near = [self._sharing(whole, k) for k in range(len(self.landmarks))]
        some = np.unique(np.concatenate(near)) if near else np.zeros(0, np.int64)
        if not len(some):
            return
        word, start, stop = window_spans(np.char.str_len(np.array(words))[some])
        order = np.argsort(word, kind="stable")
        word, start, stop = some[word[order]], start[order], stop[order]
        at = start[:, None] + np.arange(HEADS[1])
        inside = at < stop[:, None]
        w = np.where(inside, c[word[:, None], np.minimum(at, c.shape[1] - 1)], 0).astype(np.uint32)
        w = np.concatenate([np.full((len(w), 1), ord("^"), np.uint32), w], 1)
        masks, short = pair_masks(w, REACH), stop - start <= HEADS[0]
        pick, pairs = np.zeros(len(words), bool), []
        for k in range(len(self.landmarks)):
            pick[near[k]] = True
            mine = np.flatnonzero(pick[word])
            pick[near[k]] = False
            mine = mine[self._sharing(masks[mine], k)]
            pairs.append((mine, np.full(len(mine), k)))
        of, k = (np.concatenate(x) for x in zip(*pairs))
        self_ = np.full(len(w), np.nan, np.float32)
        asked = np.unique(of)
        for narrow in (True, False):
            width = HEADS[0] + 1 if narrow else HEADS[1] + 1
            need = asked[short[asked] == narrow]
            for lo in range(0, len(need), PAIRS):
                self_[need[lo : lo + PAIRS]] = raw_kernel(w[need[lo : lo + PAIRS], :width], w[need[lo : lo + PAIRS], :width])
            for slim in (True, False):
                at = np.flatnonzero((short[of] == narrow) & (self.slim[k] == slim))
                for part in (at[lo : lo + PAIRS] for lo in range(0, len(at), PAIRS)):
                    table = self.table[:, : HEADS[0] + 1] if slim else self.table
                    got = raw_kernel(w[of[part], :width], table[k[part]]) / np.sqrt(np.maximum(self_[of[part]] * self.self_[k[part]], 1e-20))
                    for i in np.flatnonzero(got >= CUT):
                        out.setdefault(words[word[of[part[i]]]], []).append((int(k[part[i]]), float(got[i]) ** POWER))


class Featurizer:
    """Rows of best landmark kernels per text; remembers which tokens and runs matter (bounded)."""

    def __init__(self, landmarks: list[str]):
        self.kernel = Kernel(landmarks)
        self.forget()

    def forget(self):
        self.known, self.near, self.runs, self.hits = set(), {}, set(), {}

    def rows(self, texts: list[str]):
        import numpy as np

        out = np.zeros((len(texts), len(self.kernel.landmarks)), np.float32)
        bags = [words_of(t) for t in texts]
        if len(self.known) > KNOWN_PIECES:
            self.forget()
        new = set().union(*bags).difference(self.known)
        self.known |= new
        parts = {p: runs_of(p) for p in new}
        runs = {r for rs in parts.values() for r in rs if len(r) >= LENGTH} - self.runs
        self.runs |= runs
        self.hits |= self.kernel.hits(list(runs))
        hits, near = self.hits, self.near
        for p, rs in parts.items():
            found = [h for r in rs for h in hits.get(r, ())]
            if found:
                near[p] = found
        i, k, v = [], [], []
        for at, bag in enumerate(bags):
            for p in bag & near.keys():
                for a, b in near[p]:
                    i.append(at)
                    k.append(a)
                    v.append(b)
        np.maximum.at(out, (np.array(i, np.int64), np.array(k, np.int64)), np.array(v, np.float32))
        return out


def labelled_sample(documents: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> DataFrame:
    """doc_id, toxic of at most ``sample`` training documents per label; never the held-out third."""
    one = labels.where("toxic is not null and doc_id is not null").groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.max("toxic").cast("int").alias("toxic"))
    one = one.where(common.fold_of(F.col("doc_id"), 3) != 1)
    pick = lambda v: one.where(F.col("toxic") == v).orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)
    ids = pick(1).unionByName(pick(0))
    return documents.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text")).join(F.broadcast(ids), "doc_id")


def choose_landmarks(sample: DataFrame) -> list[str]:
    """Words told apart by label: those over-represented in toxic documents, and a few common ones."""
    def explode(batches):
        import pyarrow as pa

        for b in batches:
            for text, toxic in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                ws = sorted({w for p in words_of(text) for w in letters_of(p, HEADS[1])})
                yield pa.RecordBatch.from_arrays([pa.array(ws, pa.string()), pa.array([toxic] * len(ws), pa.int32())], names=["word", "toxic"])

    n = {r["toxic"]: r["count"] for r in sample.groupBy("toxic").count().collect()}
    if len(n) < 2:
        return []
    df = sample.select("text", "toxic").mapInArrow(explode, "word string, toxic int").groupBy("word").agg(F.sum("toxic").alias("t"), F.sum(1 - F.col("toxic")).alias("c"))
    odds = (F.col("t") + 0.1) / n[1] / ((F.col("c") + 0.5) / n[0])
    told = df.where(F.col("t") >= 2).withColumn("gain", F.col("t") * F.log(odds)).where(odds > 4)
    out = [r["word"] for r in told.orderBy(F.desc("gain"), "word").limit(3 * LANDMARKS).collect()]
    usual = [r["word"] for r in df.where(F.length("word") > 5).orderBy(F.desc("c"), "word").limit(BACKGROUND).collect()]
    return list(dict.fromkeys(usual + out))


def landmark_kernel(k: Kernel):
    import numpy as np

    n, self_ = len(k.landmarks), k.self_.astype(np.float64)
    mm = np.stack([raw_kernel(k.table, k.table[i : i + 1]) for i in range(n)]) if n else np.zeros((0, 0))
    return (mm / np.sqrt(self_[:, None] * self_[None, :])) ** POWER


def spread(landmarks: list[str]) -> list[str]:
    """The landmarks in their order, without those too near to an earlier one; at most LANDMARKS + BACKGROUND."""
    mm, kept = landmark_kernel(Kernel(landmarks)), []
    for i in range(len(landmarks)):
        if all(mm[i, j] < TOO_NEAR**POWER for j in kept):
            kept.append(i)
    return [landmarks[i] for i in kept[: LANDMARKS + BACKGROUND]]


def fit_svm(x, y, cost: float = 1.0, steps: int = 60):
    """Squared-hinge linear SVM by Newton steps on the active set; classes weigh alike. Returns (w, b)."""
    import numpy as np

    x1 = np.hstack([x, np.ones((len(x), 1))])
    s = np.where(y == 1, 1.0, -1.0)
    weight = cost * np.where(y == 1, len(y) / 2 / max(1, y.sum()), len(y) / 2 / max(1, (1 - y).sum()))
    w, ridge = np.zeros(x1.shape[1]), np.eye(x1.shape[1])
    ridge[-1, -1] = 1e-6
    for _ in range(steps):
        on = s * (x1 @ w) < 1
        a = x1[on] * weight[on, None]
        nxt = np.linalg.solve(ridge + a.T @ x1[on], a.T @ s[on])
        if np.allclose(nxt, w, atol=1e-7):
            break
        w = nxt
    return w[:-1], w[-1]


def fit_link(f, y, steps: int = 50):
    """Logistic link a*f + b by damped Newton with smoothed targets."""
    import numpy as np

    p, n = y.sum(), (1 - y).sum()
    t = np.where(y == 1, (p + 1) / (p + 2), 1 / (n + 2))
    z, w = np.stack([f, np.ones_like(f)], 1), np.array([1.0, 0.0])
    for _ in range(steps):
        q = 1 / (1 + np.exp(-np.clip(z @ w, -30, 30)))
        h = (z * (q * (1 - q))[:, None]).T @ z + 1e-3 * np.eye(2)
        step = np.linalg.solve(h, z.T @ (q - t))
        w = w - step * min(1.0, 5 / (np.abs(step).max() + 1e-12))
    return float(w[0]), float(w[1])


def train(documents: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> dict | None:
    """landmarks, weights over raw landmark kernels, bias, link; None where a label is missing."""
    import numpy as np

    common.tuned(documents.sparkSession)
    rows = common.written(labelled_sample(documents, labels, sample), "toxicity_sample")
    landmarks = choose_landmarks(rows)
    if not landmarks:
        return None

    def features(batches):
        import pyarrow as pa

        made = Featurizer(landmarks)
        for b in batches:
            x = made.rows(b.column(0).to_pylist())
            yield pa.RecordBatch.from_arrays([b.column(1), pa.array(list(x), pa.list_(pa.float32()))], names=["toxic", "x"])

    landmarks = spread(landmarks)
    got = rows.select("text", "toxic").mapInArrow(features, "toxic int, x array<float>").toPandas()  # at most 2 * sample rows
    common.forget(rows)
    x, y = np.array(got["x"].tolist(), np.float64), got["toxic"].to_numpy().astype(np.float64)
    k = Kernel(landmarks)
    value, vector = np.linalg.eigh(landmark_kernel(k))
    nystroem = (vector / np.sqrt(np.maximum(value, 0) + 0.05)) @ vector.T
    w, b = fit_svm(x @ nystroem, y)
    raw = nystroem @ w
    slope, offset = fit_link(x @ raw + b, y)
    return {"landmarks": landmarks, "weights": raw.tolist(), "bias": float(b), "slope": slope, "offset": offset}


def scores(texts: list[str], model: dict | None):
    """numpy array of scores in 0..1."""
    import hashlib

    import numpy as np

    if model is None:
        return np.zeros(len(texts))
    key = "toxicity:" + hashlib.sha256(repr(model["landmarks"]).encode()).hexdigest()
    f = worker_cache(key, lambda: Featurizer(model["landmarks"])).rows(texts).astype(np.float64) @ np.array(model["weights"]) + model["bias"]
    return 1 / (1 + np.exp(-np.clip(model["slope"] * f + model["offset"], -30, 30)))


def toxicity_report(documents: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, held_out, score, predicted."""
    model = train(documents, labels)

    def run(batches):
        import pyarrow as pa

        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(scores(b.column(1).to_pylist(), model))], names=["doc_id", "score"])

    src = documents.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    scored = src.mapInArrow(run, "doc_id long, score double")
    return scored.select("doc_id", F.coalesce(common.fold_of(F.col("doc_id"), 3) == 1, F.lit(False)).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))


def drop_toxic(documents: DataFrame, labels: DataFrame) -> DataFrame:
    """The documents whose score stays under the threshold, all columns as they were."""
    model = train(documents, labels)
    at = documents.columns.index("text")

    def run(batches):
        import pyarrow as pa

        for b in batches:
            s = scores([t or "" for t in b.column(at).to_pylist()], model)
            yield b.filter(pa.array(s < THRESHOLD))

    return documents.mapInArrow(run, documents.schema)
