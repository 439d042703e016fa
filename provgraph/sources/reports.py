"""Other reporters of flows on the given tables: events, dialogues, document copies and page links."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .storage import bounded, stored, table

#: Places of the table in which hashes of passages are looked up first, a power of two.
FILLED = 1 << 20
_ODD = np.uint64(0x9E3779B97F4A7C15)


def event_halves(spark: SparkSession, sf_dir: str) -> DataFrame:
    """proc (user and day), asset, access, ts, ds; engine-internal events are dropped."""
    return event_accesses(table(spark, sf_dir, "events"))


def event_accesses(events: DataFrame) -> DataFrame:
    kind = F.when(F.col("event_type").isin("view", "click"), "read").when(F.col("event_type").isin("purchase", "signup"), "write")
    asset = F.get_json_object("props", "$.k")
    ds = F.to_date("ts")
    return events.select(F.concat_ws("-", F.col("user_id").cast("string"), ds.cast("string")).alias("proc"), asset.alias("asset"), kind.alias("access"), "ts", ds.alias("ds")).where("access is not null and asset is not null")


def dialogue_halves(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A conversation's user turns read, its assistant turns write, system turns are internal."""
    t = table(spark, sf_dir, "conversations")
    access = F.when(F.col("role") == "user", "read").when(F.col("role") == "assistant", "write")
    return t.select(F.col("conv_id").alias("proc"), F.col("turn").cast("bigint").alias("asset"), access.alias("access")).where("access is not null")


def copy_flows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """src, dst: each copy of a text from its first document; a group of n copies gives n - 1 rows.
    Texts are grouped by two independent hashes of their bytes."""
    d = table(spark, sf_dir, "documents")
    key = d.select("doc_id", "source", F.sha2("text", 256).alias("h"), F.length("text").alias("n"))
    first = key.groupBy("h", "n").agg(F.min("doc_id").alias("src"))
    return key.join(first, ["h", "n"]).where("doc_id > src").select("src", F.col("doc_id").alias("dst"))


def _starts(texts: DataFrame, sizes: list[int], filled: np.ndarray | None = None) -> DataFrame:
    """k, w and the id of ``texts`` (id, text): hashes of all runs of ``k`` words, for every one of ``sizes``; with
    ``filled`` only those whose place there is set. Without it, the one that begins at the second word."""

    def run(batches):
        for batch in batches:
            out, places = [], []
            for at, text in enumerate(batch.column(1)):
                words = text.as_py().encode("utf-8", "surrogatepass").split(b" ")
                if filled is None:
                    words = words[1:-1][: max(sizes)]
                h = np.fromiter(map(xxhash.xxh64_intdigest, words), np.uint64, len(words))
                w = np.zeros(len(h), np.uint64)
                for k in range(1, min(len(h), max(sizes)) + 1):
                    w = w[: len(h) - k + 1] * _ODD + h[k - 1 :]
                    w ^= w >> np.uint64(29)
                    if filled is None and k < len(h) or k not in sizes:
                        continue
                    met = w if filled is None else np.unique(w[filled[w & np.uint64(len(filled) - 1)]])
                    out.append((np.full(len(met), k, np.int32), met.view(np.int64)))
                    places.append(np.full(len(met), at, np.int64))
            if places:
                ids = batch.column(0).take(pa.array(np.concatenate(places)))
                yield pa.RecordBatch.from_arrays([ids, *(pa.array(np.concatenate(c)) for c in zip(*out, strict=True))], names=["id", "k", "w"])

    return texts.mapInArrow(run, "id long, k int, w long")


def passage_flows(spark: SparkSession, sf_dir: str, words: int = 8) -> DataFrame:
    """item_id, doc_id: benchmark passages contained in documents, wherever they start. A passage may begin and end
    inside words of a document, but its inner words stand there whole: candidates share a hash of the first
    ``words`` of them, or of all if they are fewer (an equi-join), and containment is checked on the texts.
    A table of FILLED places tells beforehand which hashes no passage has. Passages without inner words, the empty
    one too, are tested on every text."""
    docs = table(spark, sf_dir, "documents").where("text is not null").select("doc_id", "text")
    items = table(spark, sf_dir, "benchmark").where("text is not null").select("item_id", F.col("text").alias("passage"))
    inner = F.size(F.split("passage", " ")) > 2
    passages = items.where(inner).select("passage").distinct().withColumn("id", F.xxhash64("passage"))
    wanted = stored(_starts(passages.select("id", F.col("passage").alias("text")), list(range(1, words + 1))).distinct(), "passages")
    sizes = sorted(r.k for r in wanted.select("k").distinct().collect())  # at most ``words`` numbers
    found = docs.join(bounded(items.where(~inner)), F.contains("text", "passage")).select("item_id", "doc_id")
    if not sizes:
        return found
    filled = np.zeros(FILLED, bool)
    filled[[r.at for r in wanted.select(F.col("w").bitwiseAND(FILLED - 1).alias("at")).distinct().toLocalIterator()]] = True
    hits = _starts(docs.select(F.col("doc_id").alias("id"), "text"), sizes, filled).join(bounded(wanted.withColumnRenamed("id", "passage_id")), ["k", "w"])
    hits = stored(hits.select(F.col("id").alias("hit"), "passage_id").distinct(), "passage-hits")
    pairs = docs.join(bounded(hits), F.col("doc_id").eqNullSafe(F.col("hit")))
    named = items.where(inner).withColumn("passage_id", F.xxhash64("passage"))
    return found.unionByName(pairs.join(bounded(named), "passage_id").where(F.contains("text", "passage")).select("item_id", "doc_id"))


def link_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """page_id, src (host and path), dst (link resolved on the page's host), known (whether dst is a page)."""
    p = table(spark, sf_dir, "pages")
    host, path = F.parse_url("url", F.lit("HOST")), F.parse_url("url", F.lit("PATH"))
    links = p.select("page_id", host.alias("host"), F.concat(host, path).alias("src"), F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), 1)).alias("href"))
    dst = F.when(F.col("href").startswith("/"), F.concat("host", "href")).otherwise(F.regexp_replace("href", "^[a-z]+://", ""))
    pages = p.select(F.concat(host, path).alias("dst")).distinct().withColumn("is_page", F.lit(True))
    return links.select("page_id", "src", dst.alias("dst")).distinct().join(pages, "dst", "left").select("page_id", "src", "dst", F.coalesce("is_page", F.lit(False)).alias("known"))


def as_of(events: DataFrame, facts: DataFrame, key: str, names: list[str]) -> DataFrame:
    """``events`` with the latest of ``facts`` (key, ts, names) at or before their time: one window over
    the union of both, so each side is shuffled once and no pair is made."""
    e = events.select("event_id", key, "ts", F.lit(1).alias("_side"), *[F.lit(None).cast(dict(facts.dtypes)[n]).alias(n) for n in names], F.lit(None).cast("timestamp").alias("fact_ts"))
    f = facts.select(F.lit(None).cast("bigint").alias("event_id"), key, "ts", F.lit(0).alias("_side"), *names, F.col("ts").alias("fact_ts"))
    before = Window.partitionBy(key).orderBy("ts", "_side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    last = [F.last(n, ignorenulls=True).over(before).alias(n) for n in (*names, "fact_ts")]
    return e.unionByName(f).select("event_id", key, "ts", "_side", *last).where("_side = 1").drop("_side")
