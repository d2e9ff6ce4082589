"""Benchmark decontamination by winnowed fingerprints.

A window of ``span`` words is shared if a document and an item hold the same
words in the same order.  Each side hashes its k-grams (k = ``gram`` words) and
keeps the least hash of every ``span - gram + 1`` in a row, so any shared window
leaves a fingerprint on both sides.  Joining the fingerprints finds the
documents and places to look at; windows there are then compared word by word.
Very long texts are arrays within a row, so a row is what must fit a task.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import ascii_fold_key, materialize, text_tag, whole_text, without

# Fixed value: what separates words once A-Z is lowered.
SEPARATORS = "[\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+"
#: Item windows up to this many are sent to every executor (about 100 bytes each), and tables of hits up to so many bytes.
BROADCAST_ROWS, BROADCAST_BYTES = 200_000, 32 << 20


def word_keys(text: Column) -> Column:
    """The words, each as its fold key; [] for a text without words."""
    return F.filter(F.split(ascii_fold_key(text), SEPARATORS), lambda w: w != "")


def _gram_hashes(words: str, hashes: str, k: int) -> Column:
    """Hashes of all runs of k words, from the hashes of the words."""
    return F.when(
        F.size(words) >= k,
        F.transform(
            F.sequence(F.lit(0), F.size(words) - k),
            lambda i: F.xxhash64(*[F.get(F.col(hashes), i + j) for j in range(k)]),
        ),
    ).otherwise(F.array().cast("array<bigint>"))


def _hashed(rows: DataFrame) -> DataFrame:
    return rows.withColumn("__hashes", F.transform("__words", lambda w: F.xxhash64(w)))


def fingerprints(rows: DataFrame, lengths: list[int], *, span: int, gram: int) -> DataFrame:
    """rows with __prints: (len, print, lo, hi), a fingerprint and the starts of the windows of len words that it stands for.

    A window of ``span`` words is known by the least hash of its k-grams, and
    windows in a row that share it are one entry.  Shorter windows, of items
    that have no more words, are known by the hash of all their words.

    The arrays are built in steps, each a column of its own: inside a lambda an
    expression would be evaluated again for every element.  For the same reason
    they are exploded by explode_outer: for explode the optimizer infers a
    filter on the array's size and pushes it, and all these steps, below them.
    """
    entry = "array<struct<len:int,print:bigint,lo:int,hi:int>>"
    made = lambda n, value, lo, hi: F.struct(F.lit(n).alias("len"), value.alias("print"), lo.alias("lo"), hi.alias("hi"))
    rows, parts = _hashed(rows), []
    if span in lengths:
        width = span - gram + 1
        rows = rows.withColumn("__grams", _gram_hashes("__words", "__hashes", gram))
        least = F.transform(
            F.sequence(F.lit(0), F.size("__grams") - width), lambda i: F.least(*[F.get(F.col("__grams"), i + j) for j in range(width)])
        )
        rows = rows.withColumn("__least", F.when(F.size("__grams") >= width, least).otherwise(F.array().cast("array<bigint>"))).drop("__grams")
        heads = F.filter(
            F.sequence(F.lit(0), F.size("__least") - 1), lambda i: (i == 0) | (F.get("__least", i) != F.get("__least", i - 1))
        )
        rows = rows.withColumn("__heads", F.when(F.size("__least") > 0, heads).otherwise(F.array().cast("array<int>")))
        past = lambda k: F.coalesce(F.get("__heads", k + 1), F.size("__least")) - 1
        rows = rows.withColumn(f"__p{span}", F.transform("__heads", lambda i, k: made(span, F.get("__least", i), i, past(k))).cast(entry))
        rows = rows.drop("__least", "__heads")
        parts.append(f"__p{span}")
    for n in [n for n in lengths if n < span]:
        rows = rows.withColumn(f"__g{n}", _gram_hashes("__words", "__hashes", n))
        rows = rows.withColumn(f"__p{n}", F.transform(f"__g{n}", lambda g, i: made(n, g, i, i)).cast(entry)).drop(f"__g{n}")  # noqa: B023
        parts.append(f"__p{n}")
    return rows.withColumn("__prints", F.concat(*parts)).drop("__hashes", *parts)


def item_windows(items: DataFrame, item_id: str, item_text: str, span: int) -> DataFrame:
    """(__item, __len, __window): every window of every item, distinct."""
    rows = items.select(F.col(item_id).alias("__item"), word_keys(whole_text(item_text)).alias("__words")).where(
        F.size("__words") > 0
    )
    rows = rows.withColumn("__len", F.least(F.size("__words"), F.lit(span)))
    starts = F.sequence(F.lit(0), F.size("__words") - F.col("__len"))
    return (
        rows.select("__item", "__len", "__words", F.explode_outer(starts).alias("__start"))
        .select("__item", "__len", F.array_join(F.slice("__words", F.col("__start") + 1, F.col("__len")), " ").alias("__window"))
        .distinct()
    )


def contaminated_spans(
    docs: DataFrame,
    items: DataFrame,
    *,
    id_col: str = "doc_id",
    text_col: str = "text",
    item_id: str = "item_id",
    item_text: str = "text",
    span: int = 10,
    gram: int = 5,
) -> DataFrame:
    """(id, tag, start, length, window): each occurrence of an item window in a document.

    ``window`` joins to item_windows().  The fingerprints that items and
    documents share name the documents and starts to look at; these hits are
    written, and only their documents' words are taken once more, to compare
    windows there word by word.  Neither words nor texts are shuffled as long
    as the hits are few enough to be sent to the executors.
    """
    assert 1 <= gram <= span
    spark = docs.sparkSession
    windows = item_windows(items, item_id, item_text, span).select("__len", "__window").distinct()
    few = windows.groupBy("__len").count().collect()  # a row for each length up to span
    lengths = sorted(r["__len"] for r in few)
    text = F.coalesce(F.col("__text"), F.lit(""))
    rows = docs.select(F.col(id_col).alias("__id"), whole_text(text_col).alias("__text")).withColumn("__tag", text_tag(text))
    if not lengths:
        shape = rows.select("__id", "__tag", F.lit(0).alias("__start"), F.lit(0).alias("__len"), F.lit("").alias("__window")).schema
        return spark.createDataFrame([], shape)
    send = F.broadcast if sum(r["count"] for r in few) <= BROADCAST_ROWS else (lambda df: df)
    how = {"span": span, "gram": gram}
    ours = fingerprints(windows.select(F.split("__window", " ").alias("__words"), "__len"), lengths, **how)
    prints = ours.select("__len", F.explode_outer("__prints").alias("p")).where("p.len = __len").select(F.col("p.len").alias("len"), F.col("p.print").alias("print")).distinct()
    met = fingerprints(rows.select("__id", "__tag", word_keys(text).alias("__words")), lengths, **how)
    met = met.select("__id", "__tag", F.explode_outer("__prints").alias("p")).select("__id", "__tag", "p.*").join(send(prints), ["len", "print"])
    hits = met.groupBy("__id", "__tag").agg(F.collect_set(F.struct("len", "lo", "hi")).alias("__met"))
    hits = materialize(hits.withColumnsRenamed({"__id": "__hid", "__tag": "__htag"}), "benchmark-hits")
    near = _met(rows, hits, F.size("__met") * 12).select("__id", "__tag", word_keys(text).alias("__words"), "__met")
    near = near.withColumn("p", F.explode_outer("__met")).withColumn("__start", F.explode_outer(F.sequence("p.lo", "p.hi")))
    at = near.select("__id", "__tag", "__start", F.col("p.len").alias("__len"), F.array_join(F.slice("__words", F.col("__start") + 1, F.col("p.len")), " ").alias("__window"))
    return at.join(send(windows), ["__len", "__window"], "left_semi").select("__id", "__tag", "__start", "__len", "__window")


def _met(rows: DataFrame, found: DataFrame, size: Column, how: str = "inner", row_id: str = "__id") -> DataFrame:
    """rows joined to a written table of what was found in them, by __hid and __htag; sent to the executors if its bytes are few."""
    total = found.agg(F.coalesce(F.sum(size.cast("bigint") + 64), F.lit(0))).first()[0]
    side = F.broadcast(found) if total <= BROADCAST_BYTES else found
    joined = rows.join(side, F.col(row_id).eqNullSafe(F.col("__hid")) & (F.col("__tag") == F.col("__htag")), how)
    return joined.drop("__hid", "__htag")


def decontaminate(
    docs: DataFrame,
    items: DataFrame,
    *,
    id_col: str = "doc_id",
    text_col: str = "text",
    item_id: str = "item_id",
    item_text: str = "text",
    span: int = 10,
    gram: int = 5,
) -> DataFrame:
    """docs with n_words, n_hit, hit_items (sorted strings), contaminated.

    A-Z is lowered; words are runs of digits, letters a-z and characters beyond
    ASCII.  An item's windows are its runs of ``span`` words, or all its words
    if it has fewer.  A document word is hit if any occurrence of a window
    covers it; hit_items lists the items of which a window occurs.

    Cases: null or empty texts have no words, in documents and items alike, and
    are never contaminated.  Rows that repeat an id are judged each by its own
    text.  Repeated items are listed once.  A null item id is listed as no
    string.  Empty tables give an empty result, or no hits.  Columns of the
    input with the result's names give way; all others pass through.
    """
    docs = without(docs, "n_words", "n_hit", "hit_items", "contaminated")
    spans = contaminated_spans(
        docs, items, id_col=id_col, text_col=text_col, item_id=item_id, item_text=item_text, span=span, gram=gram
    )
    spans = materialize(spans, "benchmark-spans")
    windows = item_windows(items, item_id, item_text, span)
    # of words covered: spans in order, each adds what lies past the furthest end so far
    step = lambda acc, x: F.struct(
        (acc["n"] + F.greatest(F.lit(0), x["e"] - F.greatest(acc["end"], x["s"]))).alias("n"),
        F.greatest(acc["end"], x["e"]).alias("end"),
    )
    zero = F.struct(F.lit(0).alias("n"), F.lit(0).alias("end"))
    covered = spans.groupBy("__id", "__tag").agg(
        F.aggregate(
            F.array_sort(F.collect_set(F.struct(F.col("__start").alias("s"), (F.col("__start") + F.col("__len")).alias("e")))),
            zero,
            step,
            lambda acc: acc["n"],
        ).alias("__hit")
    )
    which = (
        spans.select("__id", "__tag", "__len", "__window")
        .distinct()
        .join(windows, ["__len", "__window"])
        .groupBy("__id", "__tag")
        .agg(F.array_sort(F.collect_set(F.col("__item").cast("string"))).alias("__items"))
    )
    both = covered.withColumnsRenamed({"__id": "__i", "__tag": "__t"}).join(
        which, F.col("__i").eqNullSafe(F.col("__id")) & (F.col("__t") == F.col("__tag"))
    )
    both = materialize(both.select(F.col("__i").alias("__hid"), F.col("__t").alias("__htag"), "__hit", "__items"), "benchmark-found")
    text = whole_text(text_col)
    rows = docs.withColumn("__tag", text_tag(text)).withColumn("n_words", F.size(word_keys(text)).cast("long"))
    joined = _met(rows, both, F.size("__items") * 64, "left", id_col)
    return joined.select(
        *docs.columns,
        "n_words",
        F.coalesce("__hit", F.lit(0)).cast("long").alias("n_hit"),
        F.coalesce("__items", F.array().cast("array<string>")).alias("hit_items"),
        F.coalesce(F.col("__hit") > 0, F.lit(False)).alias("contaminated"),
    )
