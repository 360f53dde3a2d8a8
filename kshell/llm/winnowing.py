"""Document fingerprints by winnowing, in DataFrame functions alone.

A text is cut into units: words of up to 24 characters between white space, and the single characters of
longer runs, so that scripts without spaces have units too, wherever a passage begins in them; a text of up to
``BRIEF`` code points is cut into single characters, as a few words make too few hashes. Every ``k``
consecutive units have a rolling hash of 64 bits, a cyclic polynomial: the units' hashes, each turned by a
bit more than the next one, under exclusive or. From each ``w`` consecutive hashes the smallest (by its upper
half) is chosen, the rightmost of equals. Upper half and place are packed into one integer, so that its minimum
settles both, and the minima of all windows come from log2(w) passes over an array. Texts of up to 8 w
hashes take smaller windows (down to one hash for up to 2 w of them), so that short texts don't hang on one
hash; the smallest of a window is the smallest of any part of it that holds it, so texts that share
``w + k - 1`` consecutive units share a chosen hash whatever their lengths. Places are kept. Equal texts have
equal fingerprints.

Cases: null and empty texts have an empty fingerprint; two empty fingerprints are alike
(1.0), an empty and another are not (0.0); texts of fewer than ``k`` units have one hash; of rows
with one doc_id each is reported, and the one of the smallest text hash stands for that
doc_id as another's neighbour; empty tables give no rows; extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from kshell.llm import common

UNIT = r"(?<!\S)\S{1,24}(?!\S)|\S"
LETTER, BRIEF = r"\S", 48
K, W = 3, 8
PLACE_BITS = 31
PLACE_MASK = (1 << PLACE_BITS) - 1


def _later_least(column: str, step: int):
    return lambda x, i: F.least(x, F.get(F.col(column), i + step))


def _turned(x: Column, bits: int) -> Column:
    return F.shiftleft(x, bits).bitwiseOR(F.shiftrightunsigned(x, 64 - bits)) if bits else x


def with_fingerprint(df: DataFrame, text: str, out: str, k: int = K, w: int = W) -> DataFrame:
    """Add ``out``: the chosen (place, hash) of the column ``text``, in text order, each place once."""
    u, h, g = f"_{out}_units", f"_{out}_hashes", f"_{out}_grams"
    cut = F.when(F.length(text) <= BRIEF, F.regexp_extract_all(F.col(text), F.lit(LETTER), F.lit(0))).otherwise(F.regexp_extract_all(F.col(text), F.lit(UNIT), F.lit(0)))
    df = df.withColumn(u, F.transform(cut, lambda x: F.xxhash64(x)))

    def gram(x: Column, i: Column) -> Column:
        now = _turned(x, k - 1)
        for j in range(1, k):
            now = now.bitwiseXOR(_turned(F.coalesce(F.get(F.col(u), i + j), F.lit(0).cast("long")), k - 1 - j))
        return now

    df = df.withColumn(h, F.slice(F.transform(F.col(u), gram), 1, F.greatest(F.size(u) - (k - 1), F.least(F.size(u), F.lit(1)))))
    df = df.withColumn(g, F.transform(F.col(h), lambda x, i: F.shiftleft(F.shiftrightunsigned(x, 32), PLACE_BITS) + (F.lit(PLACE_MASK).cast("long") - i)))
    now, reach, made = g, 1, [u, h, g]
    n = F.size(h)
    chosen = F.when(n <= 2 * w, F.col(g))
    while reach < w:
        step = min(reach, w - reach)
        new = f"{g}_{reach + step}"
        df = df.withColumn(new, F.transform(F.col(now), _later_least(now, step)))
        now, reach = new, reach + step
        made.append(new)
        windows = F.slice(F.col(now), 1, F.greatest(n - (reach - 1), F.lit(1)))
        chosen = chosen.when(n <= 2 * w * reach, windows) if reach < w else chosen.otherwise(windows)
    chosen = chosen if w > 1 else F.col(g)
    place = lambda x: (F.lit(PLACE_MASK).cast("long") - x.bitwiseAND(F.lit(PLACE_MASK).cast("long"))).cast("int")
    df = df.withColumn(out, F.array_distinct(F.transform(chosen, place)))
    return df.withColumn(out, F.transform(F.col(out), lambda p: F.struct(p.alias("place"), F.get(F.col(h), p).alias("hash")))).drop(*made)


def hashes(chosen: Column) -> Column:
    """The distinct hashes of a fingerprint."""
    return F.array_distinct(F.transform(chosen, lambda x: x["hash"]))


def low_halves(found: Column) -> Column:
    """The lower halves of hashes, which no window was chosen by."""
    return F.array_distinct(F.transform(found, lambda x: (x.bitwiseAND(F.lit(0xFFFFFFFF).cast("long")) - F.lit(1 << 31).cast("long")).cast("int")))


def places(chosen: Column) -> Column:
    return F.transform(chosen, lambda x: x["place"])


def as_text(chosen: Column) -> Column:
    """place:hash pairs, the hash in hexadecimal digits."""
    return F.array_join(F.transform(chosen, lambda x: F.concat(x["place"].cast("string"), F.lit(":"), F.hex(x["hash"]))), " ")


def likeness(a: Column, b: Column) -> Column:
    """Dice coefficient of two arrays of distinct hashes."""
    both = F.size(F.array_intersect(a, b))
    total = F.size(a) + F.size(b)
    return F.when(total == 0, F.lit(1.0)).otherwise(2.0 * both / F.when(total == 0, F.lit(1)).otherwise(total))


def neighbours(ids: DataFrame, partitions: int) -> DataFrame:
    """(doc_id, n, previous, previous_n) for distinct (doc_id, n): ``previous`` is the next larger
    doc_id, the smallest for the largest. Ranges of ids are ordered each for itself; one row a
    range ties them together."""
    ranged = common.stored(ids.repartitionByRange(partitions, "doc_id").withColumn("range", F.spark_partition_id()), "id-ranges")
    ends = ranged.groupBy("range").agg(F.min(F.struct("doc_id", "n")).alias("first"))
    line = Window.orderBy("range")
    ends = ends.select("range", F.coalesce(F.lead("first").over(line), F.first("first").over(line)).alias("beyond"))
    inside = Window.partitionBy("range").orderBy("doc_id")
    after = F.lead(F.struct("doc_id", "n")).over(inside)
    out = ranged.withColumn("after", after).join(F.broadcast(ends), "range").withColumn("after", F.coalesce("after", "beyond"))
    return out.select("doc_id", F.col("after.doc_id").alias("previous"), F.col("after.n").alias("previous_n"))


def edited_fingerprints(docs: DataFrame, k: int = K, w: int = W) -> DataFrame:
    """Fingerprints of each text and of the text whose last third is the next document's begin."""
    spark = docs.sparkSession
    base = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    ids = base.groupBy("doc_id").agg(F.max(F.length("text")).alias("n"))
    near = common.stored(neighbours(ids, int(spark.conf.get("spark.sql.shuffle.partitions"))), "neighbours")
    sent = with_fingerprint(base.join(near.withColumnRenamed("doc_id", "id"), F.col("doc_id").eqNullSafe(F.col("id"))).drop("id"), "text", "chosen", k, w)
    sent = sent.select(F.col("previous").alias("doc_id"), F.substring(F.col("text"), F.lit(1), F.floor(F.col("previous_n") / 3).cast("int")).alias("tail"), low_halves(hashes(F.col("chosen"))).alias("next_hashes"), F.xxhash64("text").alias("mark"))
    sent = sent.groupBy(F.col("doc_id").alias("id")).agg(F.min(F.struct("mark", "tail", "next_hashes")).alias("next"))
    rows = base.join(sent, base.doc_id.eqNullSafe(sent.id)).drop("id").withColumn("n_chars", F.length("text"))
    cut = F.floor(F.col("n_chars") / 3).cast("int")
    rows = rows.withColumn("edited", F.concat(F.substring(F.col("text"), F.lit(1), F.col("n_chars") - cut), F.substring(F.col("next.tail"), F.lit(1), cut)))
    rows = with_fingerprint(with_fingerprint(rows, "text", "chosen", k, w), "edited", "edited_chosen", k, w)
    rows = rows.withColumn("a", hashes(F.col("chosen"))).withColumn("b", hashes(F.col("edited_chosen")))
    return rows.select(
        "doc_id", F.col("n_chars").cast("long").alias("n_chars"), F.sha2("edited", 256).alias("edited_sha256"), as_text(F.col("chosen")).alias("fingerprint"),
        as_text(F.col("edited_chosen")).alias("edited_fingerprint"), likeness(F.col("a"), F.col("b")).alias("near_edited"), likeness(low_halves(F.col("a")), F.col("next.next_hashes")).alias("near_next"),
    )
