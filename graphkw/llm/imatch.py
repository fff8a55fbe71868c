"""Document fingerprints by I-Match over randomised lexicon subsets; DataFrame functions only.

Terms are runs of digits, letters and non-ASCII code points (A-Z lower-cased). The lexicon keeps the
terms whose document frequency lies in a band; its size is bounded by the mean number of distinct
terms per document over the band's lower share, and that bound is checked before it is broadcast.
Forty subsets draw each lexicon term by a hash of subset and term, at five rates, so that short and
long documents alike have subsets that hold a few of their terms. A signature stands for the distinct
terms of the document in one subset: the sum of the terms' 40-bit hashes, which no order of the terms
changes, so that sorting them costs nothing. The fingerprint lists the signatures; a document with no
term in the lexicon is fingerprinted by its whole text. Likeness is the share of equal signatures
among those present in either fingerprint.

Edge cases: null texts are empty; null ids sort last; equal ids are ordered by text; a single document
is its own next; repeated rows have equal fingerprints; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from graphkw.llm import common

RATES = (4, 16, 64, 256, 1024)  # one term in so many
PER_RATE = 8
SUBSETS = len(RATES) * PER_RATE
#: Share of documents a lexicon term occurs in, and the least number of documents.
BAND = (0.001, 0.05)
LEAST_DOCS = 2
#: Above so many lexicon terms the lexicon is joined by shuffle instead of broadcast.
BROADCAST_TERMS = 2_000_000
COARSE, FINE_ROWS, MOST_FINE = 200, 1000, 300
NOT_TERM = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"


def terms(text: Column) -> Column:
    return F.array_distinct(F.split(common.ascii_lower(text), NOT_TERM))


def _number(md5: Column, digits: int) -> Column:
    return F.conv(F.substring(md5, 1, digits), 16, 10).cast("long")


def lexicon(documents: DataFrame, band: tuple[float, float] = BAND) -> DataFrame:
    """term, h (40-bit hash), mask (bit r: the term belongs to subset r)."""
    n = documents.count()
    lo, hi = max(LEAST_DOCS, -int(-band[0] * n // 1)), max(LEAST_DOCS, int(band[1] * n))
    df = documents.select(F.explode(terms(F.coalesce("text", F.lit("")))).alias("term")).groupBy("term").count()
    kept = df.where((F.col("count") >= lo) & (F.col("count") <= hi) & (F.col("term") != "")).select("term")
    mask = F.lit(0).cast("long")
    for r in range(SUBSETS):
        drawn = _number(F.md5(F.concat(F.lit(f"{r}:"), F.col("term"))), 8) % RATES[r // PER_RATE] == 0
        mask = mask + F.when(drawn, F.lit(1 << r).cast("long")).otherwise(F.lit(0).cast("long"))
    return kept.select("term", _number(F.md5("term"), 10).alias("h"), mask.alias("mask"))


def id_bucket(documents: DataFrame, fine_rows: int = FINE_ROWS) -> Column:
    """An ascending range bucket of doc_id, from quantiles of the id column and equal widths inside each."""
    n, lo, hi = documents.agg(F.count(F.lit(1)), F.min("doc_id"), F.max("doc_id")).first()
    if lo is None:
        return F.lit(0).cast("long")
    cuts = documents.select(F.percentile_approx("doc_id", [i / COARSE for i in range(1, COARSE)], 10 * COARSE)).first()[0]
    cuts = sorted({lo, *cuts, hi + 1})
    fine = max(1, min(MOST_FINE, n // COARSE // fine_rows))
    edges = F.array(*(F.lit(c).cast("long") for c in cuts))
    if fine == 1:
        return F.coalesce(F.size(F.filter(edges, lambda c: c <= F.col("doc_id"))), F.lit(0)).cast("long")
    at = F.greatest(F.size(F.filter(edges, lambda c: c <= F.col("doc_id"))), F.lit(1))  # a null id is under no edge
    left, right = F.element_at(edges, at), F.element_at(edges, F.least(at + 1, F.lit(len(cuts))))
    inner = F.floor((F.col("doc_id") - left) * F.lit(fine) / F.greatest(right - left, F.lit(1)))
    return F.when(F.col("doc_id").isNotNull(), at * F.lit(fine) + F.least(F.lit(fine - 1), inner)).otherwise(F.lit(-1)).cast("long")


def paired(documents: DataFrame, fine_rows: int = FINE_ROWS) -> DataFrame:
    """bucket, guest, rid, doc_id, text, next_text: each text beside the next document's, descending doc_id.

    Texts are dealt once, by range bucket; each bucket also gets a copy of its successor's first row
    (``guest``), so the successor of its last row is at hand.
    """
    bucket = id_bucket(documents, fine_rows)
    rows = documents.select(bucket.alias("bucket"), F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    tops = documents.select(bucket.alias("bucket"), F.col("doc_id").cast("long").alias("doc_id")).groupBy("bucket").agg(F.max("doc_id").alias("doc_id"))
    down = Window.orderBy(F.desc("bucket"))  # one row per bucket, of which there are at most COARSE * MOST_FINE
    whole = down.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    hosts = tops.select(F.coalesce(F.lag("bucket").over(down), F.last("bucket").over(whole)).alias("host"), F.col("bucket").alias("of"), F.col("doc_id").alias("top"))
    guests = rows.join(F.broadcast(hosts), (F.col("bucket") == F.col("of")) & F.col("doc_id").eqNullSafe(F.col("top")))
    both = rows.withColumn("guest", F.lit(False)).unionByName(guests.select(F.col("host").alias("bucket"), "doc_id", "text", F.lit(True).alias("guest")))
    order = Window.partitionBy("bucket").orderBy("guest", F.desc_nulls_last("doc_id"), "text")
    return both.withColumns({"next_text": F.lead("text").over(order), "rid": F.row_number().over(order)})


def edited(text: Column, nxt: Column) -> Column:
    half = F.floor(F.length(text) / 2).cast("int")
    return F.concat(F.substring(text, F.lit(1), F.length(text) - half), F.substring(F.coalesce(nxt, F.lit("")), F.lit(1), half))


def likeness(a: Column, b: Column) -> Column:
    """Share of equal signatures among those present in either array; whole-text marks are equal or not."""
    same = F.size(F.filter(F.zip_with(a, b, lambda x, y: (x == y) & (x != "")), lambda z: z))
    some = F.size(F.filter(F.zip_with(a, b, lambda x, y: (x != "") | (y != "")), lambda z: z))
    return F.when(a == b, 1.0).otherwise(same / some)


def fingerprint_pairs(documents: DataFrame, band: tuple[float, float] = BAND) -> DataFrame:
    """doc_id, n_chars, edited_sha256 and the signature arrays fp, edited_fp, next_fp."""
    lex = common.written(lexicon(documents, band), "imatch_lexicon")
    p = paired(documents).withColumn("edit", edited(F.col("text"), F.col("next_text")))
    versions = F.array(F.struct(F.lit(0).alias("v"), F.md5("text").alias("whole"), terms(F.col("text")).alias("terms")), F.struct(F.lit(1).alias("v"), F.md5("edit").alias("whole"), terms(F.col("edit")).alias("terms")))
    two = p.select("bucket", "guest", "rid", "doc_id", F.length("text").cast("long").alias("n_chars"), F.sha2("edit", 256).alias("edited_sha256"), F.inline(versions))
    # A row of mask 0 stands for each version, so that versions without lexicon terms stay.
    one = two.select("bucket", "guest", "rid", "doc_id", "n_chars", "edited_sha256", "v", "whole", F.explode(F.concat("terms", F.array(F.lit("")))).alias("term"))
    blank = lex.sparkSession.range(1).select(F.lit("").alias("term"), F.lit(0).cast("long").alias("h"), F.lit(0).cast("long").alias("mask"))
    known = F.broadcast(lex.union(blank)) if lex.count() <= BROADCAST_TERMS else lex.union(blank)
    keys = ["bucket", "guest", "rid", "v"]
    bit = lambda r: F.col("mask").bitwiseAND(F.lit(1 << r).cast("long")) != 0
    sums = one.join(known, "term").groupBy(*keys).agg(F.first("doc_id").alias("doc_id"), F.first("n_chars").alias("n_chars"), F.first("edited_sha256").alias("edited_sha256"), F.first("whole").alias("whole"), *(F.sum(F.when(bit(r), F.col("h"))).alias(f"s{r}") for r in range(SUBSETS)))
    marks = F.array(*(F.coalesce(F.lower(F.hex(f"s{r}")), F.lit("")) for r in range(SUBSETS)))
    fp = F.when(F.coalesce(*(f"s{r}" for r in range(SUBSETS))).isNull(), F.transform(marks, lambda x: F.concat(F.lit("w"), F.col("whole")))).otherwise(marks)
    by_doc = sums.select(*keys, "doc_id", "n_chars", "edited_sha256", fp.alias("fp")).groupBy("bucket", "guest", "rid").agg(
        F.first("doc_id").alias("doc_id"), F.first("n_chars").alias("n_chars"), F.first("edited_sha256").alias("edited_sha256"), F.max(F.when(F.col("v") == 0, F.col("fp"))).alias("fp"), F.max(F.when(F.col("v") == 1, F.col("fp"))).alias("edited_fp"))
    order = Window.partitionBy("bucket").orderBy("rid")
    return by_doc.withColumn("next_fp", F.lead("fp").over(order)).where(~F.col("guest")).select("doc_id", "n_chars", "edited_sha256", "fp", "edited_fp", "next_fp")


def _written(fp: Column) -> Column:
    return F.when(fp[0].startswith("w"), fp[0]).otherwise(F.array_join(fp, "-"))


def imatch_report(documents: DataFrame) -> DataFrame:
    """doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next."""
    d = fingerprint_pairs(documents)
    return d.select("doc_id", "n_chars", "edited_sha256", _written(F.col("fp")).alias("fingerprint"), _written(F.col("edited_fp")).alias("edited_fingerprint"), likeness(F.col("fp"), F.col("edited_fp")).alias("near_edited"), likeness(F.col("fp"), F.col("next_fp")).alias("near_next"))


def oracle() -> str:
    """DuckDB SQL of ``imatch_report``."""
    words = lambda x: rf"list_distinct(list_filter(regexp_split_to_array(translate({x}, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x00-\x2F\x3A-\x60\x7B-\x7F]+'), lambda t: t <> ''))"
    num = lambda x, k: f"cast(('0x' || substr(md5({x}), 1, {k})) as bigint)"
    drawn = [f"{num(f"'{r}:' || term", 8)} % {RATES[r // PER_RATE]} = 0" for r in range(SUBSETS)]
    flags = ", ".join(f"{d} b{r}" for r, d in enumerate(drawn))
    sums = ", ".join(f"sum(h) filter (b{r}) s{r}" for r in range(SUBSETS))
    marks = ", ".join(f"coalesce(printf('%x', cast(s{r} as bigint)), '')" for r in range(SUBSETS))
    none = "coalesce(" + ", ".join(f"s{r}" for r in range(SUBSETS)) + ") is null"
    like = lambda a, b: f"case when {a} = {b} then 1.0::double else len(list_filter(list_zip({a}, {b}), lambda z: z[1] = z[2] and z[1] <> ''))::double / len(list_filter(list_zip({a}, {b}), lambda z: z[1] <> '' or z[2] <> '')) end"
    said = lambda a: f"case when {a}[1] like 'w%' then {a}[1] else array_to_string({a}, '-') end"
    return f"""
with d as (select doc_id, coalesce(text, '') text from documents), n as (select count(*) n from d),
t as (select doc_id, text, coalesce(lead(text) over (order by doc_id desc), first_value(text) over (order by doc_id desc)) nxt, coalesce(lead(doc_id) over (order by doc_id desc), first_value(doc_id) over (order by doc_id desc)) next_id from d),
e as (select *, substr(text, 1, length(text) - length(text) // 2) || substr(nxt, 1, length(text) // 2) edit from t),
v as (select doc_id, 0 v, text x, {words('text')} w from e union all select doc_id, 1 v, edit x, {words('edit')} w from e),
df as (select term, count(*) c from (select unnest(w) term from v where v = 0) group by 1),
lex as (select term, {num('term', 10)} h, {flags} from df, n where c >= greatest({LEAST_DOCS}, ceil({BAND[0]} * n)) and c <= greatest({LEAST_DOCS}, floor({BAND[1]} * n))),
s as (select doc_id, v, {sums} from (select doc_id, v, unnest(w) term from v) join lex using (term) group by 1, 2),
f as (select v.doc_id, v.v, case when {none} then [ 'w' || md5(x) for i in range({SUBSETS})] else [{marks}] end fp from v left join s on v.doc_id = s.doc_id and v.v = s.v)
select e.doc_id, cast(length(text) as bigint) n_chars, sha256(edit) edited_sha256, {said('a.fp')} fingerprint, {said('b.fp')} edited_fingerprint, {like('a.fp', 'b.fp')} near_edited, {like('a.fp', 'c.fp')} near_next
from e join f a on a.doc_id = e.doc_id and a.v = 0 join f b on b.doc_id = e.doc_id and b.v = 1 join f c on c.doc_id = e.next_id and c.v = 0"""
