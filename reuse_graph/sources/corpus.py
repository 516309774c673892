"""From tables to a corpus: one row per document with outlet, time order and words."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.words import tokenize


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def state(spark: SparkSession, sf_dir: str, name: str) -> tuple:
    """Names, sizes and times of a table's files: what was made from them is stale once this changes."""
    path = spark._jvm.org.apache.hadoop.fs.Path(f"{sf_dir}/{name}.parquet")
    files = path.getFileSystem(spark._jsc.hadoopConfiguration()).listStatus(path)
    return tuple(sorted((f.getPath().toString(), f.getLen(), f.getModificationTime()) for f in files))


def documents_as_corpus(docs: DataFrame, lang: str | None = None, lower: bool = False) -> DataFrame:
    """documents (doc_id, text, lang, source) -> (doc_id, outlet, pub_rank, words): ids count up in publication order."""
    if lang is not None:
        docs = docs.filter(F.col("lang") == lang)
    return docs.select("doc_id", F.col("source").alias("outlet"), F.col("doc_id").alias("pub_rank"), tokenize(F.col("text"), lower=lower).alias("words"))


def with_clock(corpus: DataFrame, events: DataFrame) -> DataFrame:
    """Adds published_at, the time of the event that carries the document's id, and pub_rank by (time, id). Documents
    without an event come last, by id."""
    clock = events.select(F.col("event_id").alias("doc_id"), F.col("ts").alias("published_at"))
    return ranked_in_time(corpus.drop("pub_rank").join(clock, "doc_id", "left"))


def ranked(rows: DataFrame, bucket: list[Column], order: list[Column], name: str = "pub_rank") -> DataFrame:
    """Ranks from 0 over (bucket, order): counts by bucket give offsets, ranks are taken inside buckets, so no single
    task ever orders all rows. Null buckets come last."""
    keys = [f"_b{i}" for i in range(len(bucket))]
    rows = rows.select("*", *[F.struct(b.isNull().alias("none"), b.alias("v")).alias(k) for k, b in zip(keys, bucket, strict=True)])
    counts = rows.groupBy(*keys).agg(F.count(F.lit(1)).alias("_n"))
    before = Window.orderBy(*keys).rowsBetween(Window.unboundedPreceding, -1)  # one row a bucket
    offsets = counts.select(*[F.col(k).alias(f"{k}_") for k in keys], F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_before"))
    inside = F.row_number().over(Window.partitionBy(*keys).orderBy(*order)) - 1
    same = [F.col(k).eqNullSafe(F.col(f"{k}_")) for k in keys]
    met = rows.withColumn("_inside", inside).join(offsets, same)
    return met.withColumn(name, (F.col("_before") + F.col("_inside")).cast("long")).drop("_before", "_inside", *keys, *[f"{k}_" for k in keys])


def ranked_in_time(timed: DataFrame, grain: str = "day") -> DataFrame:
    """pub_rank 0.. over (published_at, doc_id), documents without a time last."""
    return ranked(timed, [F.date_trunc(grain, F.col("published_at").cast("timestamp"))], [F.col("published_at").asc_nulls_last(), F.col("doc_id").asc()])


#: Ranks that a bucket of dense() spans at most.
SPAN = 100_000


def dense(corpus: DataFrame) -> DataFrame:
    """pub_rank without gaps, as after a filter."""
    old = corpus.withColumnRenamed("pub_rank", "_old")
    return ranked(old, [F.floor(F.col("_old") / SPAN)], [F.col("_old").asc()]).drop("_old").select(*corpus.columns)


def sliced(corpus: DataFrame, n_slices: int) -> DataFrame:
    """Adds slice 0..n-1: equal consecutive shares of the publication order of the documents given. The ranks at which
    slices begin are found without the words, which stay where they are unless ranks are missing or held twice."""
    total, known = corpus.agg(F.count(F.lit(1)), F.count_distinct("pub_rank")).first()
    if known < total:
        return dense(corpus).withColumn("slice", F.floor(F.col("pub_rank") * n_slices / F.lit(max(1, total))).cast("int"))
    places = [-(-k * total // n_slices) for k in range(1, n_slices)]
    at = ranked(corpus.select(F.col("pub_rank").alias("at")), [F.floor(F.col("at") / SPAN)], [F.col("at").asc()])
    begins = {r["pub_rank"]: r["at"] for r in at.filter(F.col("pub_rank").isin(places)).collect()}
    begun = [F.lit(begins[k]) <= F.col("pub_rank") for k in places if k in begins]
    return corpus.withColumn("slice", sum((b.cast("int") for b in begun), F.lit(0)))


def kept_apart(corpus: DataFrame, by: str = "slice") -> DataFrame:
    """The corpora of all slices as one, whose words carry their slice: no n-gram occurs in two slices, so one run over
    all of them finds what a run over each would."""
    return corpus.withColumn("words", F.transform("words", lambda w: F.concat_ws(":", F.col(by).cast("string"), w)))


def slice_of(words: Column) -> Column:
    return F.element_at(F.split(F.element_at(words, 1), ":", 2), 1).cast("int")


def plain_pages(pages: DataFrame, drop: tuple[str, ...] = ("script", "style", "nav", "footer")) -> DataFrame:
    """pages (page_id, url, html) -> (doc_id, outlet, text): markup, advertising and layout removed, outlet = host."""
    text = F.col("html")
    for tag in drop:
        text = F.regexp_replace(text, f"(?is)<{tag}\\b.*?</{tag}>", " ")
    text = F.regexp_replace(text, "(?s)<!--.*?-->", " ")
    text = F.regexp_replace(text, '(?is)<div class="ad".*?</div>', " ")
    text = F.regexp_replace(text, "(?is)<head\\b.*?</head>", " ")
    text = F.regexp_replace(text, "(?s)<[^>]*>", " ")
    for entity, mark in (("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&nbsp;", " "), ("&copy;", "©"), ("&middot;", "·"), ("&amp;", "&")):
        text = F.replace(text, F.lit(entity), F.lit(mark))
    text = F.trim(F.regexp_replace(text, "[ \\t\\r\\n]+", " "))
    return pages.select(F.col("page_id").alias("doc_id"), F.parse_url("url", F.lit("HOST")).alias("outlet"), text.alias("text"))


def pages_as_corpus(pages: DataFrame) -> DataFrame:
    return plain_pages(pages).select("doc_id", "outlet", F.col("doc_id").alias("pub_rank"), tokenize(F.col("text")).alias("words"))


def conversations_as_corpus(turns: DataFrame) -> DataFrame:
    """One document per turn; outlet = role and a bucket of the conversation id; order = (conversation, turn)."""
    outlet = F.concat_ws("-", "role", (F.col("conv_id") % 10).cast("string"))
    rows = turns.select("conv_id", "turn", outlet.alias("outlet"), tokenize(F.col("text")).alias("words"))
    rows = ranked(rows, [F.floor(F.col("conv_id") / 1000)], [F.col("conv_id").asc(), F.col("turn").asc()])
    return rows.select(F.col("pub_rank").alias("doc_id"), "outlet", "pub_rank", "words")


def vocabulary(corpus: DataFrame) -> DataFrame:
    """(word, word_id): ids count words by falling frequency, then word. Ranks come from counts by frequency class."""
    freq = corpus.select(F.explode("words").alias("word")).groupBy("word").agg(F.count(F.lit(1)).alias("n"))
    classes = freq.groupBy("n").agg(F.count(F.lit(1)).alias("_k")).select("n", F.coalesce(F.sum("_k").over(Window.orderBy(F.desc("n")).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("_before"))
    # Words of one frequency are many (most occur once): a prefix of the hash-free order key keeps ranking tasks small.
    freq = freq.withColumn("_lead", F.substring("word", 1, 2))
    leads = freq.groupBy("n", "_lead").agg(F.count(F.lit(1)).alias("_k")).select("n", "_lead", F.coalesce(F.sum("_k").over(Window.partitionBy("n").orderBy("_lead").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("_lead_before"))
    inside = F.row_number().over(Window.partitionBy("n", "_lead").orderBy("word"))
    return freq.join(classes, "n").join(leads, ["n", "_lead"]).select("word", (F.col("_before") + F.col("_lead_before") + inside).cast("long").alias("word_id"), F.col("n").alias("n"))


def encode_words(corpus: DataFrame, vocab: DataFrame) -> DataFrame:
    """(doc_id, codes): words replaced by their ids, in place."""
    at = corpus.select("doc_id", F.posexplode("words").alias("pos", "word")).join(vocab.select("word", "word_id"), "word")
    return at.groupBy("doc_id").agg(F.transform(F.array_sort(F.collect_list(F.struct("pos", "word_id"))), lambda x: x["word_id"]).alias("codes"))


def decode_words(coded: DataFrame, vocab: DataFrame) -> DataFrame:
    at = coded.select("doc_id", F.posexplode("codes").alias("pos", "word_id")).join(vocab.select("word", "word_id"), "word_id")
    return at.groupBy("doc_id").agg(F.transform(F.array_sort(F.collect_list(F.struct("pos", "word"))), lambda x: x["word"]).alias("words"))
