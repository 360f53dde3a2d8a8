"""Benchmark decontamination over a distributed positional inverted index.

``build_index`` stores one posting (term, document, position) for each occurrence of a word in
the corpus, for the terms of a test vocabulary or for all; files are partitioned by
documents, as the scan was, so that building it moves no data. A query reads the list lengths
from the index, takes from each phrase its rarest terms, shifts their lists by the terms'
offsets in the phrase and intersects them; what is left is held against the lists of all
other terms of the phrase. ``phrase_matches`` gives exact phrases, ``proximity_matches``
documents that have all terms of a phrase within a span. DataFrame operations only.

Words: A-Z are lower-cased, then maximal runs of characters other than
U+0000-2F, 3A-60 and 7B-7F. Cases: null texts have no words; rows of one doc_id with different
texts are documents of their own, equal rows are reported each; empty tables give no rows or no
hits; extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from kshell.llm import common

#: What stands between words, in lower-cased text.
BETWEEN = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: In place of a word after the last one: its position is the document's number of words. No word holds U+0000.
END = "\x00"
END_TERM = -1
KEY = ["doc_id", "row"]


def with_words(df: DataFrame, text: Column, out: str = "w") -> DataFrame:
    """Add ``out``: the words of ``text``. Cutting between words leaves an empty string at an end that isn't a word."""
    lowered = F.translate(F.coalesce(text.cast("string"), F.lit("")), UPPER, LOWER)
    df = df.withColumn("_cut", F.split(lowered, BETWEEN, -1))
    head = (F.get("_cut", F.lit(0)) == "").cast("int")
    tail = ((F.size("_cut") > 1) & (F.element_at("_cut", -1) == "")).cast("int")
    return df.withColumn(out, F.slice("_cut", head + 1, F.size("_cut") - head - tail)).drop("_cut")


def phrases(items: DataFrame, id_col: str = "item_id", text_col: str = "text") -> DataFrame:
    """(item, n, j, word): the words of each item, with items without words left out."""
    cut = with_words(items.select(F.col(id_col).cast("long").alias("item"), F.col(text_col).alias("text")), F.col("text"))
    return cut.where(F.size("w") > 0).select("item", F.size("w").alias("n"), F.posexplode("w").alias("j", "word")).distinct()


def vocabulary(items: DataFrame) -> DataFrame:
    """(word, term): numbers for the distinct words of phrases."""
    return items.select("word").distinct().select("word", (F.row_number().over(Window.orderBy("word"))).cast("int").alias("term"))


def build_index(docs: DataFrame, terms: DataFrame | None = None, path: str | None = None) -> DataFrame:
    """Write and return the postings (term, doc_id, row, pos). ``terms`` (word, term) restricts
    them to a test vocabulary and numbers them; without it a term is its word's 64-bit hash."""
    spark = docs.sparkSession
    cut = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.hash(F.col("text")).alias("row"), F.col("text"))
    each = with_words(cut, F.col("text")).select("doc_id", "row", F.posexplode(F.concat("w", F.array(F.lit(END)))).alias("pos", "word"))
    if terms is None:
        postings = each.select(F.when(F.col("word") == END, F.lit(END_TERM).cast("long")).otherwise(F.xxhash64("word")).alias("term"), *KEY, "pos")
    else:
        terms = terms.unionByName(spark.createDataFrame([(END, END_TERM)], "word string, term int"))
        postings = each.join(common.small(terms), "word").select("term", *KEY, "pos")
    path = path or common.scratch(spark, "postings")
    postings.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(postings.schema).parquet(path)


def _window_starts(items: DataFrame, window: int) -> DataFrame:
    """(item, s, size): the starts of an item's windows; a shorter item is one window."""
    n = items.select("item", "n").distinct()
    return n.select("item", F.least("n", F.lit(window)).alias("size"), F.explode(F.sequence(F.lit(0), F.greatest(F.col("n") - window, F.lit(0)))).alias("s"))


def phrase_matches(index: DataFrame, items: DataFrame, window: int = 10, lists: int = 2) -> DataFrame:
    """(doc_id, row, item, hits): documents with an occurrence of a window of an item, and the
    positions that the windows cover. ``items``: (item, n, j, word, term)."""
    postings = index.where(F.col("term") != END_TERM)
    lengths = postings.groupBy("term").agg(F.count(F.lit(1)).alias("df"))
    items = common.stored(items.join(lengths, "term", "left").na.fill(0, ["df"]), "phrase-terms")
    # The rarest terms of each window, by the lengths of their lists.
    starts = _window_starts(items, window)
    within = starts.join(items, "item").where((F.col("j") >= F.col("s")) & (F.col("j") < F.col("s") + F.col("size")))
    rank = F.row_number().over(Window.partitionBy("item", "s").orderBy("df", "j"))
    chosen = within.withColumn("rank", rank).where(F.col("rank") <= lists)
    chosen = common.stored(chosen.select("item", "s", "j", "term", "df"), "rarest-terms")
    # Windows of which one term is in no document are out.
    windows = chosen.groupBy("item", "s").agg(F.collect_list("j").alias("need"), F.min("df").alias("least")).where("least > 0")
    needs = windows.groupBy("item").agg(F.collect_set("need").alias("needs"))
    anchors = chosen.join(windows.select("item", "s"), ["item", "s"], "left_semi").select("item", "j", "term").distinct()
    # Offset-adjusted lists of the rarest terms, met on (document, item, place of the item).
    shifted = postings.join(common.small(anchors), "term").select(*KEY, "item", (F.col("pos") - F.col("j")).alias("at"), "j")
    met = shifted.groupBy(*KEY, "item", "at").agg(F.collect_set("j").alias("js")).where(F.size("js") >= F.least(F.lit(lists), F.lit(window)) if window < lists else F.lit(True))
    left = met.join(common.small(needs, 8 * F.size("needs")), "item").where(F.exists("needs", lambda need: F.size(F.array_except(need, F.col("js"))) == 0))
    left = common.stored(left.select(*KEY, "item", "at"), "phrase-candidates")
    # The lists of all terms of the items at these places.
    whole = items.groupBy("item").agg(F.first("n").alias("n"), F.array_sort(F.collect_list(F.struct("j", "term"))).alias("jt")).select("item", "n", F.col("jt.term").alias("terms"))
    places = left.join(common.small(whole), "item")
    places = F.broadcast(places) if left.limit(common.BROADCAST_ROWS // 4 + 1).count() <= common.BROADCAST_ROWS // 4 else places
    j = F.col("pos") - F.col("at")
    equal = postings.join(places, KEY).where((j >= 0) & (j < F.col("n")) & (F.get("terms", j) == F.col("term")))
    equal = equal.groupBy(*KEY, "item", "at", "n").agg(F.array_sort(F.collect_set(j)).alias("js"))
    size = F.least(F.col("n"), F.lit(window))
    full = F.filter("js", lambda x, i: F.get("js", i + size - 1) == x + size - 1)
    hits = F.transform(full, lambda x: F.sequence(x + F.col("at"), x + F.col("at") + size - 1))
    return equal.select(*KEY, "item", F.array_distinct(F.flatten(hits)).alias("hits")).where(F.size("hits") > 0)


def proximity_matches(index: DataFrame, items: DataFrame, span: int) -> DataFrame:
    """(doc_id, row, item): documents that hold all terms of an item within ``span`` words, in any order."""
    need = items.select("item", "term").distinct()
    many = need.groupBy("item").agg(F.count(F.lit(1)).alias("n"))
    found = index.where(F.col("term") != END_TERM).join(common.small(need), "term").join(common.small(many), "item")
    near = Window.partitionBy(*KEY, "item").orderBy("pos").rangeBetween(0, span - 1)
    return found.withColumn("seen", F.size(F.collect_set("term").over(near))).where(F.col("seen") == F.col("n")).select(*KEY, "item").distinct()


def decontaminate(docs: DataFrame, benchmark: DataFrame, window: int = 10, lists: int = 2) -> DataFrame:
    """Per document: doc_id, n_words, n_hit, n_items, items (ids as sorted strings), contaminated."""
    items = phrases(benchmark)
    terms = common.stored(vocabulary(items), "test-vocabulary")
    items = items.join(terms, "word")
    index = build_index(docs, terms)
    found = phrase_matches(index, items, window, lists)
    found = common.stored(found, "phrase-matches")
    hit = found.select(*KEY, F.explode("hits").alias("pos")).groupBy(*KEY).agg(F.countDistinct("pos").alias("n_hit"))
    which = found.groupBy(*KEY).agg(F.array_sort(F.collect_set(F.col("item").cast("string"))).alias("items"))
    sizes = index.where(F.col("term") == END_TERM).select(*KEY, F.col("pos").cast("long").alias("n_words"))
    out = sizes.join(hit.join(which, KEY), KEY, "left")
    return out.select(
        "doc_id", "row", "n_words", F.coalesce("n_hit", F.lit(0)).cast("long").alias("n_hit"), F.coalesce("items", F.array().cast("array<string>")).alias("items")
    ).withColumn("n_items", F.size("items").cast("long")).withColumn("contaminated", F.col("n_hit") > 0)


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, window: int = 10) -> DataFrame:
    """The rows of ``docs`` without those that hold an occurrence of a benchmark window."""
    bad = common.stored(decontaminate(docs, benchmark, window).where("contaminated").select("doc_id", "row").distinct(), "contaminated")
    rows = common.apart(docs, doc_id=F.col("doc_id").cast("long"), row=F.hash("text"))
    hit = common.small(bad.withColumnsRenamed({"doc_id": "bad_id", "row": "bad_row"}))
    return common.together(rows.join(hit, F.col("doc_id").eqNullSafe(F.col("bad_id")) & (F.col("row") == F.col("bad_row")), "left_anti"), docs)
