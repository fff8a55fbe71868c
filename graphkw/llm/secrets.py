"""Secret scan with corpus-wide ownership frequency.

Every whole text is scanned once. Three base kinds have fixed patterns; a fourth, ``opaque``,
proposes long mixed-class tokens of high entropy outside the base spans. The hash of each candidate
value is then counted over the corpus by distinct repositories (documents) and owners (sources):
a value seen under many owners is a copied example, one tied to few owners looks like a live
credential. ``opaque`` candidates become spans only when owner-specific; base spans always stay.

Edge cases: a null or empty text has no spans; a null source is an owner of its own; repeated rows
are scanned each for itself; extra columns are ignored; an empty table gives an empty table.
"""

from __future__ import annotations

import re

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphkw.llm import common

# The base patterns and the least length each match must have.
ASSIGN = r"(password|passwd|secret|token|api_?key)[\"']?\x20*[:=]\x20*[\"']?([A-Za-z0-9+/_.=-]+)"
ACCESS = r"AKIA[A-Z0-9]+"
HEX = r"[0-9a-f]+"
ASSIGN_LEAST, ACCESS_LEAST, HEX_LEAST = 6, 20, 24
KINDS = ("assign", "access", "hex", "opaque")

OPAQUE_LEAST = 24
OPAQUE_ENTROPY = 4.0
#: A value under this many owners or more is a widely copied example.
COPIED_OWNERS = 3

SCANNED = "rid long, doc_id long, owner string, n_assign long, n_access long, n_hex long, base_sha256 string, found array<struct<start:int,end:int,kind:int,value:long>>"


def _entropy(token: str) -> float:
    from collections import Counter
    from math import log2

    n = len(token)
    return -sum(c / n * log2(c / n) for c in Counter(token).values())


def scanner():
    """A function text -> list of (start, end, kind index, value); offsets in code points."""
    assign = re.compile(ASSIGN, re.I | re.A)
    access = re.compile(rf"AKIA[A-Z0-9]{{{ACCESS_LEAST - 4},}}")
    # A maximal run is long enough exactly if this finds it; shorter runs never match.
    hexes = re.compile(rf"[0-9a-f]{{{HEX_LEAST},}}")
    opaque = re.compile(rf"[A-Za-z0-9+/_-]{{{OPAQUE_LEAST},}}")
    assigns = re.compile(r"[:=]")

    def scan(text: str) -> list[tuple[int, int, int, str]]:
        out = []
        if assigns.search(text):
            out += [(m.start(), m.end(), 0, m[2]) for m in assign.finditer(text) if m.end(2) - m.start(2) >= ASSIGN_LEAST]
        if "AKIA" in text:
            out += [(m.start(), m.end(), 1, m[0]) for m in access.finditer(text)]
        out += [(m.start(), m.end(), 2, m[0]) for m in hexes.finditer(text)]
        base = list(out)
        for m in opaque.finditer(text):
            t = m[0]
            if re.search("[0-9]", t) and re.search("[a-z]", t) and re.search("[A-Z]", t) and _entropy(t) >= OPAQUE_ENTROPY and not any(s < m.end() and m.start() < e for s, e, _, _ in base):
                out.append((m.start(), m.end(), 3, t))
        return out

    return scan


def scan_documents(documents: DataFrame, owner: str = "source") -> DataFrame:
    """One row per document with its candidates (``found``) and base counts; see ``SCANNED``."""
    src = documents.select(F.monotonically_increasing_id().alias("rid"), F.col("doc_id").cast("long").alias("doc_id"), F.col(owner).cast("string").alias("owner"), F.coalesce("text", F.lit("")).alias("text"))

    def run(batches):
        import hashlib

        import pyarrow as pa
        import xxhash

        scan = scanner()
        kind_t = pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32()), ("kind", pa.int32()), ("value", pa.int64())]))
        for b in batches:
            counts, shas, found = ([], [], []), [], []
            for text in b.column(3).to_pylist():
                spans = scan(text)
                base = sorted((s, k, e) for s, e, k, _ in spans if k < 3)
                for k in range(3):
                    counts[k].append(sum(x[1] == k for x in base))
                shas.append(hashlib.sha256(",".join(f"{KINDS[k]}:{s}:{e}" for s, k, e in base).encode()).hexdigest())
                found.append([{"start": s, "end": e, "kind": k, "value": xxhash.xxh64_intdigest(v.encode()) - (1 << 63)} for s, e, k, v in spans])
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), b.column(2), *(pa.array(c, pa.int64()) for c in counts), pa.array(shas, pa.string()), pa.array(found, kind_t)], names=["rid", "doc_id", "owner", "n_assign", "n_access", "n_hex", "base_sha256", "found"])

    return src.mapInArrow(run, SCANNED)


def ownership(candidates: DataFrame) -> DataFrame:
    """Per value hash: distinct repositories and owners, pre-aggregated twice so that a hot value stays small."""
    per_owner = candidates.groupBy("value", "owner").agg(F.countDistinct("doc_id").alias("repos"))
    return per_owner.groupBy("value").agg(F.sum("repos").alias("n_repos"), F.count(F.lit(1)).alias("n_owners"))


def secret_spans(scanned: DataFrame, copied_owners: int = COPIED_OWNERS) -> DataFrame:
    """(rid, start, end, kind, n_repos, n_owners, copied) for every reported span of a scanned table."""
    one = scanned.where(F.size("found") > 0).select("rid", "doc_id", "owner", F.inline("found"))
    judged = one.join(ownership(one), "value")
    return judged.withColumn("copied", F.col("n_owners") >= copied_owners).where((F.col("kind") < 3) | ~F.col("copied"))


def secret_report(documents: DataFrame, owner: str = "source", copied_owners: int = COPIED_OWNERS) -> DataFrame:
    """One row per document: base counts and digest, every span, and how its values are owned."""
    common.tuned(documents.sparkSession)
    scanned = common.written(scan_documents(documents, owner), "secret_scan")
    spans = secret_spans(scanned, copied_owners)
    names = F.array(*(F.lit(k) for k in KINDS))
    label = F.concat_ws(":", F.element_at(names, F.col("kind") + 1), F.col("start").cast("string"), F.col("end").cast("string"))
    per_doc = spans.groupBy("rid").agg(
        F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("start", "kind", label.alias("said")))), lambda x: x["said"]), ",").alias("spans"),
        F.count_if("copied").alias("n_copied"),
        F.count_if(~F.col("copied")).alias("n_owner_specific"),
    )
    return scanned.drop("found", "owner").join(per_doc, "rid", "left").select(
        "doc_id", "n_assign", "n_access", "n_hex", "base_sha256", F.coalesce("spans", F.lit("")).alias("spans"),
        F.coalesce("n_copied", F.lit(0)).alias("n_copied"), F.coalesce("n_owner_specific", F.lit(0)).alias("n_owner_specific"),
    )
