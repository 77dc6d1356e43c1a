"""Line dedup by content-defined line chunks.

A rolling hash over neighbouring line hashes marks a boundary where it is a
strict local maximum, so boundaries move with the content and every inner chunk
has at least two lines.  Chunks of two or more lines with words that occur
elsewhere in the corpus are removed except at their first place, the smallest
(doc_id, text hash, chunk number), after their bytes have been compared.
Everything is DataFrame expressions.

Defined results: a null text is empty (one empty line, never removed); null
``doc_id`` sorts first; rows equal in ``doc_id`` and text are one document and
fare alike; chunks without two lines that hold words are never removed; other
columns pass through untouched.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import scratch
from .quality import BLANKS, pinned


def _digest(name: str):
    return F.md5 if name == "md5" else (lambda c: F.sha2(c, 512))


def chunked(docs: DataFrame, digest: str = "md5") -> DataFrame:
    """``docs`` with ``_chunks``: (text, lines with words, digest) per chunk."""
    d = _digest(digest)
    out = docs.withColumn("_lines", F.split(F.coalesce("text", F.lit("")), "\n", -1))
    out = out.withColumn("_hash", F.transform("_lines", F.md5))
    rolled = lambda h, i: F.when(i > 0, F.md5(F.concat(F.get("_hash", i - 1), h))).otherwise("")
    out = out.withColumn("_roll", F.transform("_hash", rolled))
    r = lambda i: F.coalesce(F.get("_roll", i), F.lit(""))
    out = out.withColumn("_starts", F.filter(F.sequence(F.lit(0), F.size("_lines") - 1), lambda i: (i == 0) | ((r(i - 1) > r(i - 2)) & (r(i - 1) > r(i)))))
    part = lambda s, k: F.slice("_lines", s + 1, F.coalesce(F.get("_starts", k + 1), F.size("_lines")) - s)
    out = out.withColumn("_parts", F.transform("_starts", part))
    worded = lambda a: F.size(F.filter(a, lambda x: F.translate(x, BLANKS, "") != ""))
    out = out.withColumn("_parts", F.transform("_parts", lambda a: F.struct(F.array_join(a, "\n").alias("t"), worded(a).alias("n"), F.size(a).alias("lines"))))
    return out.withColumn("_chunks", pinned(F.transform("_parts", lambda p: F.struct(p["t"].alias("t"), p["n"].alias("n"), p["lines"].alias("lines"), d(p["t"]).alias("d"))))
                          ).drop("_lines", "_hash", "_roll", "_starts", "_parts")


def _places(digest: str, docs: DataFrame) -> DataFrame:
    """(_id, _key, no, d) of every chunk that may be removed."""
    # Outer explode: the inner one infers a filter that would inline every projection below it.
    slim = chunked(docs, digest).select("_id", "_key", F.transform("_chunks", lambda c: F.struct(c["d"].alias("d"), c["n"].alias("n"))).alias("_chunks"))
    return slim.select("_id", "_key", F.posexplode_outer("_chunks").alias("no", "c")).where("c.n >= 2").select("_id", "_key", "no", F.col("c.d").alias("d"))


def marked(docs: DataFrame, digest: str = "md5") -> DataFrame:
    """``docs`` (with ``_id``, ``_key``) plus ``_chunks`` and ``_drop``, the numbers of chunks that go."""
    places = scratch.store(_places(digest, docs), "chunks")
    place = F.struct("_id", "_key", "no")
    repeated = places.groupBy("d").agg(F.min(place).alias("first"), F.max(place).alias("last")).where("first <> last").select("d", "first")
    repeated = scratch.store(repeated, "repeated")
    found = places.join(repeated, "d").select("_id", "_key", "d", "no", (place != F.col("first")).alias("again"))
    per_doc = found.groupBy("_id", "_key").agg(F.sort_array(F.collect_set(F.struct("no", "again"))).alias("_found"))
    per_doc = per_doc.select(F.col("_id").alias("_i"), F.col("_key").alias("_k"), "_found")
    both = docs.join(per_doc, docs["_id"].eqNullSafe(F.col("_i")) & (docs["_key"] == F.col("_k")), "left").drop("_i", "_k")
    both = scratch.store(both, "found")
    out = chunked(both, digest)
    # Byte comparison of all chunks with equal digests.
    texts = out.where("_found is not null").select(F.explode_outer(F.transform("_found", lambda f: F.get("_chunks", f["no"]))).alias("c"))
    unequal = texts.select("c.d", "c.t").groupBy("d").agg(F.min("t").alias("a"), F.max("t").alias("b")).where("a <> b")
    if digest == "md5" and not unequal.isEmpty():
        return marked(docs, "sha512")
    scratch.drop(places)
    again = F.transform(F.filter("_found", lambda f: f["again"]), lambda f: f["no"])
    return out.withColumn("_drop", F.coalesce(again, F.array().cast("array<int>"))).drop("_found")


def _identified(docs: DataFrame) -> DataFrame:
    return docs.withColumns({"_id": docs["doc_id"], "_key": F.xxhash64(docs["text"])})


def _kept(chunks: str = "_chunks") -> Column:
    kept = F.filter(chunks, lambda c, i: ~F.array_contains("_drop", i))
    return F.array_join(F.transform(kept, lambda c: c["t"]), "\n")


def dedup_lines(docs: DataFrame) -> DataFrame:
    """``docs`` with repeated chunks taken out of ``text``; rows without any are unchanged."""
    # The text is not in _row: it would be stored and exchanged twice.
    whole = docs.select(docs["doc_id"].alias("doc_id"), docs["text"].alias("text"), F.struct(*[docs[c] for c in docs.columns if c != "text"]).alias("_row"))
    out = marked(_identified(whole))
    text = F.when(F.size("_drop") > 0, _kept()).otherwise(F.col("text"))
    return out.select(*[text.alias(c) if c == "text" else F.col("_row")[c].alias(c) for c in docs.columns])


def contract(docs: DataFrame) -> DataFrame:
    """(doc_id, n_lines, n_removed, kept_sha256) of every row."""
    out = marked(_identified(docs.select("doc_id", "text")))
    lines = lambda a: F.aggregate(a, F.lit(0).cast("long"), lambda s, c: s + c["lines"])
    gone = F.filter("_chunks", lambda c, i: F.array_contains("_drop", i))
    return out.select("doc_id", lines("_chunks").alias("n_lines"), lines(gone).alias("n_removed"), F.sha2(_kept(), 256).alias("kept_sha256"))


ORACLE = """
with l as (select doc_id, string_split(coalesce(text, ''), chr(10)) as w from documents),
x as (select doc_id, unnest(range(0, len(w))) as i, unnest(w) as s from l),
h as (select doc_id, i, s, case when i > 0 then md5(md5(lag(s) over p) || md5(s)) else '' end as r from x
      window p as (partition by doc_id order by i)),
b as (select doc_id, i, s, case when i > 0 and lag(r) over p > coalesce(lag(r, 2) over p, '') and lag(r) over p > r then 1 else 0 end as cut
      from h window p as (partition by doc_id order by i)),
n as (select doc_id, i, s, sum(cut) over (partition by doc_id order by i) as no from b),
c as (select doc_id, no, string_agg(s, chr(10) order by i) as t, count(*) as lines,
             count(*) filter (where regexp_matches(s, '[^\\x20\\x09-\\x0D]')) as worded from n group by doc_id, no),
f as (select *, first_value(doc_id) over q as d0, first_value(no) over q as n0 from c
      window q as (partition by t order by doc_id, no)),
k as (select *, worded >= 2 and (doc_id <> d0 or no <> n0) as gone from f)
select doc_id, sum(lines)::bigint as n_lines, coalesce(sum(lines) filter (where gone), 0)::bigint as n_removed,
       sha256(coalesce(string_agg(t, chr(10) order by no) filter (where not gone), '')) as kept_sha256
from k group by doc_id"""
