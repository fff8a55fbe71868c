"""Token counts at every prefix, and token ids, of byte-level BPE texts.

Counting: the encoding of a prefix ends in exactly one token that is compatible with the encoding
of what precedes it, so a left-to-right dynamic program over a piece's bytes yields the number of
tokens of every prefix. Pieces are what lies between single spaces; each distinct piece is solved
once per worker (bounded cache) and a document's table is the running sum over its pieces.
Truncation ("how much text fits in b tokens") and budget questions read that table; nothing is
encoded again.

The tables are a written table of their own; questions are answered from it alone. A step that 16 bits cannot hold
(a run of over 32,767 tokens that one more letter joins) is refused by an error, never stored wrong.

Edge cases: a null text counts as empty and has no tokens; the special token's own string inside a
text is one token, as the library does by default; very long texts are streamed piece by piece.
"""

from __future__ import annotations

import struct

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphkw.llm import common
from graphkw.llm.common import worker_cache

#: Distinct pieces kept per Python worker; the cache is cleared beyond.
CACHE_PIECES = 400_000
CONTRACTIONS = ("'re", "'ve", "'ll")  # fixed: the pattern's two-letter contractions
# Fixed: Unicode's white space, which is what the pattern's \\s means.
WHITE = frozenset("\t\n\x0b\x0c\r \x85\xa0\u1680\u2000\u2001\u2002\u2003\u2004\u2005\u2006\u2007\u2008\u2009\u200a\u2028\u2029\u202f\u205f\u3000")
SINGLE = (1,)


def default_vocabulary() -> str:
    from graphkw import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def _byte_alphabet() -> dict[str, int]:
    """The printable stand-in of each byte in byte-level vocabularies: visible Latin-1 stands for itself."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(rest)}


class PrefixCounter:
    """Exact token counts of every prefix of a text."""

    def __init__(self, path: str):
        import json

        import regex

        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        back = _byte_alphabet()
        special = {t["content"] for t in spec["added_tokens"]}
        self.special = sorted(special)
        self.ids = {bytes(back[c] for c in k): v for k, v in spec["model"]["vocab"].items() if k not in special}
        self.order = {}
        for at, m in enumerate(spec["model"]["merges"]):
            a, b = m if isinstance(m, list) else m.split(" ")
            self.order[bytes(back[c] for c in a), bytes(back[c] for c in b)] = at
        self.longest = max(map(len, self.ids))
        self.word = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+")
        self.cut = regex.compile(r"(?<=\S) (?=\S)")
        self.odd = regex.compile(r"\s\s")
        self.simple = regex.compile(r"[^\s']+").fullmatch
        self.marks = regex.compile("|".join(map(regex.escape, self.special))) if special else None
        self.bytes_of = {v: k for k, v in self.ids.items()}
        ids = self.ids
        self.rank = {ids[a + b]: at for (a, b), at in self.order.items()}
        self.halves = {ids[a + b]: (ids[a], ids[b]) for a, b in self.order}
        self.pairs = {ids[a] << 32 | ids[b]: at for (a, b), at in self.order.items()}
        # One merge makes each token, out of parts made before it: then a token's parts are always the same.
        self.regular = len(self.halves) == len(self.order) and all(self.rank.get(h, -1) < self.rank[t] for t, x in self.halves.items() for h in x)
        self.spines: tuple[dict, dict] = ({}, {})
        lengths: dict[bytes, set[int]] = {}
        for t in ids:
            if len(t) > 1:
                for end in {t[-2:], t[-3:]}:
                    lengths.setdefault(end, {1}).add(len(t))
        # By the last two bytes and, where a token ends in them, by the last three.
        self.ending = {k: sorted({n for n in v | {2} if len(k) == 2 or n != 2 or k[-2:] in ids}, reverse=True) for k, v in lengths.items()}
        self.fits: dict[int, bool] = {}
        self.whole: dict[int, bool] = {}
        self.words: dict[str, tuple[int, ...]] = {}
        self.word_steps: dict[str, bytes] = {}
        self.pieces: dict[str, tuple[int, ...]] = {}
        self.steps: dict[str, bytes] = {}

    def _merge(self, raw: bytes) -> list[bytes]:
        """Merge by merge order; used where the spines cannot tell."""
        parts = [raw[i : i + 1] for i in range(len(raw))]
        order = self.order
        while len(parts) > 1:
            at, best = min((order.get((parts[i], parts[i + 1]), 1 << 30), i) for i in range(len(parts) - 1))
            if at == 1 << 30:
                break
            parts[best : best + 2] = [parts[best] + parts[best + 1]]
        return parts

    def _spine(self, token: int, side: int) -> list[tuple[int, int]]:
        """(rank of the merge that ends it, part) of the parts that lie at one end of a token, from byte to whole."""
        got = self.spines[side].get(token)
        if got is None:
            got, at = [], token
            while at is not None:
                halves = self.halves.get(at)
                got.append((self.rank.get(at, -1), at))
                at = halves[side] if halves else None
            got.reverse()
            # Each part lives until the next one is made.
            got = self.spines[side][token] = [(part, got[i + 1][0] if i + 1 < len(got) else 1 << 30) for i, (_, part) in enumerate(got)]
        return got

    def _fit(self, left: int, right: int) -> bool:
        """Whether the two tokens, side by side, stay two: no merge across their border comes first.

        The parts at the border change as each token is built. At any time one part of the left token's right
        end meets one of the right token's left end; were their merge's turn before the next change of either,
        it would cross the border. The left token's own merges go first where ranks are equal.
        """
        if len(self.fits) > 1_500_000:
            self.fits.clear()
        if self.regular:
            a, b, pairs = self._spine(left, 1), self._spine(right, 0), self.pairs
            i = j = 0
            ok = True
            while True:
                (x, x_ends), (y, y_ends) = a[i], b[j]
                turn = pairs.get(x << 32 | y, 1 << 30)
                # Equal ranks: leftmost first, so a merge inside the left token precedes, one inside the right follows.
                if turn < x_ends and turn <= y_ends and turn < 1 << 30:
                    ok = False
                    break
                if x_ends == y_ends == 1 << 30:
                    break
                if x_ends <= y_ends:
                    i += 1
                else:
                    j += 1
        else:
            pair = [self.bytes_of[left], self.bytes_of[right]]
            ok = self._merge(pair[0] + pair[1]) == pair
        self.fits[left << 32 | right] = ok
        return ok

    def _extend(self, raw: bytes, last: list[int], count: list[int]) -> None:
        """Carry the program on to the end of raw; last and count hold its entries so far."""
        ids, fits, ending = self.ids, self.fits, self.ending
        for i in range(len(last), len(raw) + 1):
            # Lengths of tokens that end in the bytes before i, longest first.
            for n in (ending.get(raw[i - 3 : i]) if i > 2 else None) or (ending.get(raw[i - 2 : i], SINGLE) if i > 1 else SINGLE):
                j = i - n
                if j < 0:
                    continue
                t = ids.get(raw[j:i])
                if t is None:
                    continue
                if j:
                    ok = fits.get(last[j] << 32 | t)
                    if ok is None:
                        ok = self._fit(last[j], t)
                else:
                    ok = self.whole.get(t)
                    if ok is None:
                        ok = self.whole[t] = len(self._merge(raw[:i])) == 1
                if ok:
                    last.append(t)
                    count.append(count[j] + 1)
                    break

    def prefixes(self, raw: bytes) -> list[int]:
        """Token count of raw[:i] for i in 0..len(raw), within one pre-token."""
        last, count = [-1], [0]
        self._extend(raw, last, count)
        return count

    def learn(self, words) -> None:
        """Solve many pre-tokens; in sorted order each goes on from the prefix it shares with the one before."""
        import numpy as np

        before, last, count = b"", [-1], [0]
        names, raws, flat, known, extend = [], [], [], self.words, self._extend
        for raw, w in sorted((w.encode(), w) for w in words):
            k, most = 0, min(len(raw), len(before))
            while k < most and raw[k] == before[k]:
                k += 1
            del last[k + 1 :], count[k + 1 :]
            extend(raw, last, count)
            known[w] = tuple(count)
            names.append(w)
            raws.append(raw)
            flat += count[1:]
            before = raw
        if not names:
            return
        # Steps of all words at once, at the bytes that end a code point.
        x = np.frombuffer(b"".join(raws), np.uint8)
        ends = np.r_[(x[1:] & 0xC0) != 0x80, True]
        size = np.fromiter(map(len, raws), np.int64, len(raws))
        counts, first = np.array(flat, np.int64)[ends], np.cumsum(ends)[np.cumsum(size) - size] - ends[np.cumsum(size) - size]
        steps = np.diff(counts, prepend=0)
        steps[first] = counts[first]
        if np.abs(steps).max() > 32767:
            raise OverflowError("a step of a prefix table exceeds 16 bits")
        packed, edge = steps.astype("<i2").tobytes(), [*(2 * first).tolist(), 2 * len(steps)]
        self.word_steps.update((w, packed[i:j]) for w, i, j in zip(names, edge, edge[1:]))

    def _counts(self, word: str):
        got = self.words.get(word)
        return self.prefixes(word.encode()) if got is None else got

    def _piece(self, piece: str) -> tuple[int, ...]:
        """Token count after each code point of a piece that starts at a cut or at the text's start."""
        out: list[int] = []
        before = 0  # tokens of the pre-tokens that are complete
        run, run_before = "", 0  # the white space that the prefix ends in
        for w in self.word.findall(piece):
            counts = self._counts(w)
            at = 0
            for k, c in enumerate(w):
                at += len(c.encode())
                if c in WHITE:
                    if not run:
                        run_before = before + (counts[at - len(c.encode())] if k else 0)
                    run += c
                    out.append(run_before + (counts[at] if len(run) == k + 1 else self._counts(run)[-1]))
                else:
                    run = ""
                    out.append(before + (k + 1 if w in CONTRACTIONS and k == 1 else counts[at]))
            before += counts[-1]
        # The last prefix is the whole piece: its final white space, if any, was one run already.
        return tuple(out)

    def split(self, text: str) -> list[str]:
        """Pieces whose pre-tokens do not depend on their neighbours."""
        if self.odd.search(text) or text[:1] in WHITE or text[-1:] in WHITE:
            parts = self.cut.split(text)
            return [parts[0], *(" " + p for p in parts[1:])]
        head, *rest = text.split(" ")
        return [head, *(" " + p for p in rest)]

    def of_piece(self, piece: str) -> tuple[int, ...]:
        got = self.pieces.get(piece)
        if got is None:
            got = self._piece(piece)
            if len(piece) <= 64:
                if len(self.pieces) >= CACHE_PIECES:
                    self.pieces.clear()
                self.pieces[piece] = got
        return got

    def sections(self, text: str) -> list[tuple[str, bool]]:
        """Stretches of plain text and of special strings, in order."""
        if not self.marks or not any(s in text for s in self.special):
            return [(text, False)]
        out, at = [], 0
        for m in self.marks.finditer(text):
            out += [(text[at : m.start()], False), (m[0], True)]
            at = m.end()
        return [*out, (text[at:], False)]

    def _steps(self, counts) -> bytes:
        """Little-endian 16-bit steps from one prefix to the next."""
        return struct.pack(f"<{len(counts)}h", *(b - a for a, b in zip((0, *counts), counts)))

    def steps_of(self, texts: list[str]) -> list[bytes]:
        """The prefix table of each whole text, as steps (see ``_steps``): what lies between single spaces is solved
        once while remembered, and a text's table is its pieces' tables one after another.
        """
        if len(self.steps) >= CACHE_PIECES:
            for held in (self.steps, self.words, self.word_steps):
                held.clear()
        heads, cut = [], []
        for text in texts:
            head, *rest = [""] if self.marks and any(m in text for m in self.special) else self.cut.split(text) if self.odd.search(text) or text[:1] in WHITE or text[-1:] in WHITE else text.split(" ")
            heads.append(head)
            cut.append(rest)
        steps = self.steps
        new = set().union(*cut).difference(steps)
        words = {p: [" " + p] if p.isalpha() else self.word.findall(" " + p) for p in new}
        self.learn({w for x in words.values() for w in x}.difference(self.words))
        of_word = self.word_steps.__getitem__
        for p, x in words.items():
            # Without inner space or apostrophe every pre-token starts a new count.
            steps[p] = b"".join(map(of_word, x)) if self.simple(p) else self._steps(self._piece(" " + p))
        of = steps.__getitem__
        return [
            self._steps(self._piece(h)) + b"".join(map(of, x)) if h else self._steps(self.table(t)[1:].tolist())
            for t, h, x in zip(texts, heads, cut)
        ]

    def totals_of(self, texts: list[str]) -> list[int]:
        """Tokens of each whole text: the last entry of its prefix table."""
        import numpy as np

        return [int(np.frombuffer(s, "<i2").sum(dtype=np.int64)) for s in self.steps_of(texts)]

    def total(self, text: str) -> int:
        return self.totals_of([text])[0]

    def table(self, text: str):
        """numpy int32 array: tokens of text[:i] for every i in 0..len(text).

        A special string counts as plain text until it is complete, then as one token.
        """
        import numpy as np

        out, base, tail, tail_tokens = [np.zeros(1, np.int32)], 0, "", 0
        for part, special in self.sections(text):
            if special:
                grow = np.array([self.total_plain(tail + part[: i + 1]) - tail_tokens for i in range(len(part))], np.int32)
                grow[-1] = 1
                tail, tail_tokens = "", 0
                out.append(base + grow)
                base += 1
            elif part:
                for p in self.split(part):
                    got = np.array(self.of_piece(p), np.int32)
                    out.append(base + got)
                    base += int(got[-1])
                    tail, tail_tokens = p, int(got[-1])
        return np.concatenate(out)

    def total_plain(self, text: str) -> int:
        return sum(self._piece(p)[-1] for p in self.split(text)) if text else 0


def counter(path: str) -> PrefixCounter:
    return worker_cache(f"prefix:{path}", lambda: PrefixCounter(path))


TABLE = "doc_id long, n_bytes long, n_tokens long, prefix binary"


def prefix_tables(documents: DataFrame, vocabulary: str | None = None) -> DataFrame:
    """doc_id, n_bytes, n_tokens and ``prefix``: the table as steps from one prefix to the next (int16, zstandard)."""
    common.tuned(documents.sparkSession)
    path = vocabulary or default_vocabulary()

    def run(batches):
        import numpy as np
        import pyarrow as pa
        import zstandard

        c, pack = counter(path), zstandard.ZstdCompressor(level=1)
        for b in batches:
            texts = b.column(1).to_pylist()
            steps = c.steps_of(texts)
            n = [int(np.frombuffer(s, "<i2").sum(dtype=np.int64)) for s in steps]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([len(t.encode()) for t in texts], pa.int64()), pa.array(n, pa.int64()), pa.array([pack.compress(s) for s in steps], pa.binary())], names=["doc_id", "n_bytes", "n_tokens", "prefix"])

    src = documents.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    return src.mapInArrow(run, TABLE)


def answers(tables: DataFrame, budget: int) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit and fit_chars, read from prefix tables; no text is needed.

    fit_chars: code points of the longest prefix with at most ``budget`` tokens.
    """
    def run(batches):
        import numpy as np
        import pyarrow as pa

        for b in batches:
            n = np.zeros(b.num_rows, np.int64)
            fit = np.zeros(b.num_rows, np.int64)
            for i, packed in enumerate(b.column(2).to_pylist()):
                table = unpack(packed)
                n[i], fit[i] = table[-1], len(table) - 1 - int(np.argmax(table[::-1] <= budget))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(n), pa.array(n > budget), pa.array(fit)], names=["doc_id", "n_bytes", "n_tokens", "over_limit", "fit_chars"])

    return tables.select("doc_id", "n_bytes", "prefix").mapInArrow(run, "doc_id long, n_bytes long, n_tokens long, over_limit boolean, fit_chars long")


def token_counts(documents: DataFrame, limit: int = 1024, vocabulary: str | None = None) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit, fit_chars for every document, from its stored prefix table."""
    return answers(common.written(prefix_tables(documents, vocabulary), "prefix_tables"), limit)


def unpack(prefix: bytes):
    """The counts of a stored table: entry i is the number of tokens of the first i code points."""
    import numpy as np
    import zstandard

    return np.r_[0, np.cumsum(np.frombuffer(zstandard.ZstdDecompressor().decompress(prefix), "<i2").astype(np.int64))]


def fitting_prefix(prefix: bytes, budget: int) -> int:
    """Code points of the longest prefix with at most ``budget`` tokens."""
    import numpy as np

    return int(np.flatnonzero(unpack(prefix) <= budget)[-1])
