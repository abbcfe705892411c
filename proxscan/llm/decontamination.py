"""Benchmark passages in documents: a prefix-filtered join, verified word by word.

Each benchmark item gives its windows of 13 words (a shorter item is one window). An occurrence
of a window contains all its words in place, so a prefix of one word suffices to find it: the one
that is rarest in the documents. Only document words that are some window's rarest word are
looked at further; the window must fit into the text around it (positional and length bounds),
and then every word is compared. Built-in expressions only. Word arrays never leave the task
that split them; where the windows are too many to be sent to the words, a word takes its neighbours along.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .storage import written

WINDOW = 13
#: A table is broadcast if its rows hold at most so many bytes; larger ones are joined by a shuffle.
BROADCAST_BYTES = 32 << 20
_UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
#: All ASCII characters that are neither digits nor letters part words; fixed pattern (upper case is folded before).
_GAP = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"


def words(text: Column) -> Column:
    """Words of a text with A-Z in lower case; of a null text, none."""
    folded = F.translate(F.coalesce(text.cast("string"), F.lit("")), _UPPER, _UPPER.lower())
    # one regular expression parts the text; only its two ends can be empty
    parts = F.split(F.concat(F.lit(" "), folded, F.lit(" ")), _GAP)
    return F.slice(parts, F.lit(2), F.size(parts) - 2)


def _small(df: DataFrame, row_bytes: Column) -> bool:
    """Whether the rows are proven to hold at most BROADCAST_BYTES."""
    return (df.agg(F.sum(row_bytes + 64)).first()[0] or 0) <= BROADCAST_BYTES


def _bounded(df: DataFrame, row_bytes: Column) -> DataFrame:
    """``df`` marked for broadcast if its rows are proven small."""
    return F.broadcast(df) if _small(df, row_bytes) else df


def item_windows(benchmark: DataFrame, window: int = WINDOW, item_col: str = "item_id", text_col: str = "text") -> DataFrame:
    """Distinct windows of each item: item_id, window (array of words). Items without words have none."""
    w = benchmark.select(F.col(item_col).alias("item_id"), words(F.col(text_col)).alias("w"))
    starts = F.when(F.size("w") >= window, F.sequence(F.lit(1), F.size("w") - (window - 1))).when(F.size("w") > 0, F.array(F.lit(1)))
    return w.select("item_id", "w", F.explode(starts).alias("s")).select("item_id", F.expr(f"slice(w, s, {window})").alias("window")).distinct()


#: What a row is known by: rows that agree in these have the same id and text.
_KEYS = ["doc_id", "digest", "size"]


def _keys() -> list[Column]:
    return [F.col("doc_id"), F.xxhash64("text").alias("digest"), F.octet_length("text").alias("size")]


def _rarest(docs: DataFrame, windows: DataFrame) -> DataFrame:
    """Of each distinct window, the word that is rarest in all documents, its place and the whole window; windows with a word that no document has are left out."""
    vocabulary = windows.select(F.explode("window").alias("word")).distinct()
    seen = docs.select(F.explode(words(F.col("text"))).alias("word")).join(_bounded(vocabulary, F.octet_length("word")), "word").groupBy("word").agg(F.count("*").alias("n"))
    # one line a word of the benchmark; written once, so that its size can be checked before the join by word, whose keys are skewed
    seen = written(seen, "benchmark-words")
    placed = windows.select("window").distinct().select("window", F.posexplode("window").alias("offset", "word"))
    rare = placed.join(_bounded(seen, F.octet_length("word")), "word", "left").groupBy("window").agg(F.min(F.struct(F.coalesce("n", F.lit(0)).alias("n"), "word", "offset")).alias("first"))
    named = rare.where("first.n > 0").select(F.col("first.word").alias("word"), F.col("first.offset").alias("offset"), F.size("window").alias("length"), F.concat_ws(" ", "window").alias("wanted"))
    return written(named, "rarest-words")


def _occurrences(docs: DataFrame, rare: DataFrame, window: int) -> DataFrame:
    """Of each row with an occurrence: its key, spans (start, length) and windows, both without repeats.

    A small table of windows comes to the words. Otherwise each word meets the windows by a shuffle, and takes along
    no more than the words around it, up to ``window`` - 1 on both sides.
    """
    small = _small(rare, F.octet_length("wanted") + F.octet_length("word"))
    places = docs.select(*_keys(), words(F.col("text")).alias("w")).select(*_KEYS, "w", F.posexplode("w").alias("at", "word"))
    fits = (F.col("at") >= F.col("offset")) & (F.col("at") - F.col("offset") + F.col("length") <= F.col("upto"))
    if small:
        places = places.withColumn("from", F.lit(0)).withColumn("upto", F.size("w"))
        rare = F.broadcast(rare)
    else:
        first = F.greatest(F.lit(0), F.col("at") - (window - 1))
        places = places.select(*_KEYS, "at", "word", first.alias("from"), F.size("w").alias("upto"), F.slice("w", first + 1, F.lit(2 * window - 1)).alias("w"))
    same = F.concat_ws(" ", F.expr("slice(w, at - `from` - offset + 1, length)")) == F.col("wanted")
    found = places.join(rare, "word").where(fits).where(same).select(*_KEYS, (F.col("at") - F.col("offset")).alias("start"), "length", "wanted")
    return found.groupBy(*_KEYS).agg(F.collect_set(F.struct("start", "length")).alias("spans"), F.collect_set("wanted").alias("windows"))


def _found(docs: DataFrame, benchmark: DataFrame, window: int) -> DataFrame:
    """Rows of ``docs`` (doc_id, text) that hold a window, by key: hit words, items and the items' digest."""
    windows = written(item_windows(benchmark, window), "windows")
    # rows with equal id and text hold the same occurrences: one line for them
    per_doc = written(_occurrences(docs, _rarest(docs, windows), window), "occurrences")
    ends = F.expr(
        "aggregate(array_sort(spans), named_struct('upto', 0, 'hit', 0L),"
        " (a, s) -> named_struct('upto', greatest(a.upto, s.start + s.length), 'hit', a.hit + greatest(0, s.start + s.length - greatest(a.upto, s.start))), a -> a.hit)"
    )
    named = windows.select(F.concat_ws(" ", "window").alias("wanted"), F.col("item_id").cast("string").alias("item_id")).distinct()
    items = (
        per_doc.select(*_KEYS, F.explode("windows").alias("wanted")).join(_bounded(named, F.octet_length("wanted") + F.octet_length("item_id")), "wanted")
        .select(*_KEYS, "item_id").distinct().groupBy(*_KEYS)
        .agg(F.count("*").alias("n_items"), F.sha2(F.concat_ws(",", F.array_sort(F.collect_list("item_id"))), 256).alias("items_sha256"))
    )
    hits = per_doc.select(*_KEYS, ends.alias("n_hit"))
    both = [hits[k].eqNullSafe(items[k]) for k in _KEYS]
    return hits.join(items, both).select(*[hits[k].alias(f"hit_{k}") for k in _KEYS], "n_hit", "n_items", "items_sha256")


def _marked(docs: DataFrame, benchmark: DataFrame, window: int) -> DataFrame:
    """Every row's key and n_words, with what _found says of it."""
    hits = _found(docs, benchmark, window)
    rows = docs.select(*_keys(), F.size(words(F.col("text"))).cast("bigint").alias("n_words"))
    return rows.join(hits, [rows[k].eqNullSafe(hits[f"hit_{k}"]) for k in _KEYS], "left")


def contamination(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW) -> DataFrame:
    """For every row of ``docs``: doc_id, n_words, n_hit, n_items, items_sha256, contaminated.

    A word inside an occurrence of a window of an item is hit; contaminated: n_hit > 0 and
    20 * n_hit >= n_words. Null and empty texts have no words; null ids and repeated rows are kept; rows that share an id
    but not the text are judged each by its own text; items
    without words match nothing; an empty benchmark hits nothing. Other columns are not read.
    """
    joined = _marked(docs.select("doc_id", "text"), benchmark, window).withColumn("n_hit", F.coalesce("n_hit", F.lit(0)).cast("bigint"))
    return joined.select(
        "doc_id", "n_words", "n_hit", F.coalesce("n_items", F.lit(0)).cast("bigint").alias("n_items"),
        F.coalesce("items_sha256", F.sha2(F.lit("").cast("binary"), 256)).alias("items_sha256"), F.expr("n_hit > 0 AND 20 * n_hit >= n_words").alias("contaminated"),
    )


def without_contaminated(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW) -> DataFrame:
    """The rows of ``docs``, with all columns, that contamination() doesn't call contaminated.

    Rows go by id and text, not by id alone: a clean row that shares its id (or has none) with a contaminated one stays.
    """
    hits = _found(docs.select("doc_id", "text"), benchmark, window)
    n_words = F.size(words(docs["text"]))
    bad = (20 * hits["n_hit"] >= n_words) & (hits["n_hit"] > 0)
    same = [k.eqNullSafe(hits[f"hit_{n}"]) for k, n in zip((docs["doc_id"], F.xxhash64(docs["text"]), F.octet_length(docs["text"])), _KEYS)]
    return docs.join(hits, [*same, bad], "left_anti")
