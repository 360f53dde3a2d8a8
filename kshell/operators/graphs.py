"""Projections of content tables, and edge builders on them.

Each builder gives canonical edges (u, v). Pairs come from an equi-join on a shared key; the number
of pairs is the sum of the squares of the keys' fan-outs; hot keys are split into pairs of blocks, and
builders of dense kinds take ``max_fanout`` (None: no bound) for graphs that leave such keys out.
"""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from kshell.functions.nearest import nearest
from kshell.functions.text import words
from kshell.model import canonical, mirror
from kshell.plans.rounds import bounded_broadcast, forget, kept

#: Ids of one key that meet in one group, and the mark between a key and a name.
FANOUT_BLOCK, KEY_MARK = 1024, "|"
#: Groups that the ids of one key are dealt to while they are made distinct.
KEY_PARTS = 32
#: Vertices that are sent to the groups of keys, and not the groups to them.
COVERED = 500_000


def project_topic(df: DataFrame, predicate: Column | str, columns: Iterable[str] | None = None) -> DataFrame:
    """Rows of a topic and the columns asked for: both reach the scan."""
    out = df.where(predicate)
    return out.select(*columns) if columns else out


def project_keywords(df: DataFrame, text_col: str, keywords: Iterable[str], mode: str = "any") -> DataFrame:
    """Rows whose text holds any or all of the words."""
    want = F.array(*[F.lit(w.lower()) for w in keywords])
    have = words(F.col(text_col))
    return df.where(F.arrays_overlap(have, want) if mode == "any" else F.size(F.array_except(want, have)) == 0)


def project_many(df: DataFrame, topics: dict[str, Column]) -> DataFrame:
    """A row a topic that it belongs to, named in view_key: one scan for all topics."""
    marks = F.array(*[F.when(cond, F.lit(name)) for name, cond in topics.items()])
    return df.withColumn("view_key", F.explode(F.filter(marks, lambda x: x.isNotNull())))


def term_adjacency_edges(df: DataFrame, text_col: str = "text", key: str | None = None) -> DataFrame:
    """Words that stand next to each other in a text. With ``key``, edges of each key."""
    own = [key] if key else []
    cut = df.select(*own, words(F.col(text_col)).alias("w"))
    pair = F.explode(F.arrays_zip(F.slice("w", 1, F.size("w") - 1).alias("a"), F.slice("w", 2, F.size("w") - 1).alias("b")))
    pairs = cut.where(F.size("w") > 1).select(*own, pair.alias("p")).select(*own, F.col("p.a").alias("a"), F.col("p.b").alias("b")).where("a <> b")
    return pairs.select(*own, F.least("a", "b").alias("u"), F.greatest("a", "b").alias("v")).distinct()


def document_term_edges(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Documents (d:) and their words (t:). A document's words are distinct by themselves, so only pairs of ids that stand on
    several rows, which are counted before, are shuffled to be made distinct."""
    rows = df.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"))
    pairs = lambda x: x.select(F.concat(F.lit("d:"), F.col("id").cast("string")).alias("u"), F.explode(F.array_distinct(words(F.col("text")))).alias("w")).select("u", F.concat(F.lit("t:"), "w").alias("v"))
    again = kept(rows.groupBy(F.col("id").alias("twice")).agg(F.count(F.lit(1)).alias("c")).where("c > 1").select("twice"), "repeated")
    if again.isEmpty():
        return pairs(rows)
    again, same = bounded_broadcast(again), F.col("id").eqNullSafe(F.col("twice"))
    return pairs(rows.join(again, same, "left_anti")).unionByName(pairs(rows.join(again, same, "left_semi")).distinct())


def _sharing(pairs: DataFrame, max_fanout: int | None, block: int = FANOUT_BLOCK, own: Iterable[str] = ()) -> DataFrame:
    """Edges between ids that share a key, from distinct (own..., key, id), one graph for each ``own``. The ids of a key are
    dealt to blocks of about ``block``, and each two blocks of it meet in a group of their own, so a hot key is spread
    over many tasks. ``max_fanout`` leaves out keys of more ids (the caller's choice of a graph, None: all keys count)."""
    keys = [*own, "key"]
    sizes = pairs.groupBy(*keys).agg(F.count(F.lit(1)).alias("c")).where("c > 1")
    if max_fanout is not None:
        sizes = sizes.where(F.col("c") <= max_fanout)
    return _meeting(pairs.join(sizes, keys), keys, block).select(*own, "u", "v").distinct()


def _meeting(sized: DataFrame, keys: list[str], block: int, *more: str) -> DataFrame:
    """(keys..., u, v, and each of ``more`` of both ends, in any order), each two ids of a key once, from (keys..., id, c ids of the key)."""
    dealt = sized.withColumn("n", F.ceil(F.col("c") / block).cast("int"))
    dealt = dealt.withColumn("mine", F.pmod(F.xxhash64("id"), F.col("n")).cast("int"))
    # the lower block of a group is on one side, the higher on the other; a block meets itself by u < v
    side = lambda c, low, high: dealt.select(*keys, F.col("id").alias(c), *[F.col(x).alias(f"{x}_{c}") for x in more], low.alias("low"), high.alias("high"))
    left = side("u", F.col("mine"), F.explode(F.sequence("mine", F.col("n") - 1)))
    right = side("v", F.explode(F.sequence(F.lit(0), F.col("mine"))), F.col("mine"))
    met = left.join(right, [*keys, "low", "high"]).where((F.col("low") < F.col("high")) | (F.col("u") < F.col("v")))
    return met.select(*keys, F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v"), *[f"{x}_{c}" for x in more for c in "uv"])


def _sharing_once(pairs: DataFrame, max_fanout: int | None, block: int = FANOUT_BLOCK) -> DataFrame:
    """The edges of ``_sharing`` from distinct (key, id) where ids have few keys: two ids meet in the largest key that they share
    alone, so that no pair is sent to be made distinct. Keys of the same ids count as one."""
    pairs = pairs.where("id is not null")
    sizes = pairs.groupBy("key").agg(F.count(F.lit(1)).alias("c")).where("c > 1")
    if max_fanout is not None:
        sizes = sizes.where(F.col("c") <= max_fanout)
    sized = kept(pairs.join(sizes, "key"), "sized")
    alike = sized.where(F.col("c") <= block).groupBy("key").agg(F.array_sort(F.collect_list("id")).alias("ids")).select("ids").distinct()
    hot = sized.where(F.col("c") > block)
    number = F.monotonically_increasing_id().alias("g")  # kept before it is read, so it is the same for all readers
    lists = kept(alike.select("ids", F.lit(None).cast(pairs.schema["key"].dataType).alias("key")).unionByName(hot.select(F.lit(None).cast(alike.schema["ids"].dataType).alias("ids"), "key").distinct()).select("ids", "key", number), "lists")
    some = lists.where("ids is not null").select("g", F.size("ids").cast("bigint").alias("c"), F.explode("ids").alias("id"))
    rows = kept(some.unionByName(hot.join(lists.where("key is not null").select("key", "g"), "key").select("g", "c", "id")), "rows")
    place = F.struct((-F.col("c")).alias("c"), "g")
    mine = rows.groupBy("id").agg(F.collect_list(place).alias("all"))
    before = F.transform(F.filter("all", lambda x: x < F.col("place")), lambda x: x["g"])
    return _meeting(rows.withColumn("place", place).join(mine, "id").select("g", "id", "c", before.alias("before")), ["g"], block, "before").where(~F.arrays_overlap("before_u", "before_v")).select("u", "v")


def shared_line_keys(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", longer_than: int = 20) -> DataFrame:
    """(key, id): documents and their lines, by the lines' SHA-256, so that no text is shuffled."""
    lines = df.select(F.col(id_col).alias("id"), F.explode(F.array_distinct(F.split(text_col, "\n", -1))).alias("line")).where(F.length("line") > longer_than)
    return lines.select(F.unhex(F.sha2("line", 256)).alias("key"), "id").distinct()


def shared_line_edges(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", longer_than: int = 20, max_fanout: int | None = None) -> DataFrame:
    """Documents that share a line."""
    return _sharing_once(shared_line_keys(df, id_col, text_col, longer_than), max_fanout)


def pairs_of_keys(pairs: DataFrame) -> int:
    """Pairs of ids that share a key, counted once a key, from distinct (key, id): at least as many as the graph's edges."""
    sizes = pairs.where("id is not null").groupBy("key").agg(F.count(F.lit(1)).alias("c"))
    return int(sizes.agg(F.sum(F.expr("c * (c - 1) div 2"))).first()[0] or 0)


def _settled(pairs: DataFrame, top: int) -> tuple[DataFrame, DataFrame]:
    """(ids with a key of more than ``top`` ids; (key, id, c, sure) of smaller keys that have another id)."""
    pairs = kept(pairs.where("id is not null"), "pairs")
    sizes = kept(pairs.groupBy("key").agg(F.count(F.lit(1)).alias("c")).where("c > 1"), "sizes")
    # few keys are sent to the pairs, so these aren't shuffled a second time
    sized = kept(pairs.join(bounded_broadcast(sizes), "key"), "sized")
    forget(pairs)
    certain = kept(sized.where(F.col("c") > top).select("id").distinct(), "certain")
    small = sized.where(F.col("c") <= top).join(certain.withColumn("sure", F.lit(True)), "id", "left").withColumn("sure", F.coalesce("sure", F.lit(False)))
    return certain, small.join(small.where("not sure").select("key").distinct(), "key", "left_semi")


def _settled_rows(rows: DataFrame, top: int) -> tuple[DataFrame, DataFrame]:
    """As ``_settled``, of (key, id) with repeats, where most keys are large: ids are marked at a few hashed places of a key, and one
    with more than ``top`` marks has more than ``top`` ids, so that its pairs aren't sent. All other keys are counted."""
    rows, words = rows.where("id is not null"), -(-2 * (top + 1) // 64)
    place = f"cast(pmod(xxhash64(id), {64 * words}) as int)"
    marks = " + ".join(f"bit_count(bit_or(if({place} div 64 = {w}, shiftleft(1L, {place} % 64), 0L)))" for w in range(words))
    large = kept(rows.groupBy("key").agg(F.expr(marks).alias("marks")).where(F.col("marks") > top).select("key"), "large")
    keys = bounded_broadcast(large)
    lists = rows.join(keys, "key", "left_anti").groupBy("key").agg(F.collect_set("id").alias("ids")).where(F.size("ids") > 1)
    sized = kept(lists.select("key", F.size("ids").alias("c"), F.explode("ids").alias("id")), "sized")
    certain = rows.join(keys, "key", "left_semi").select("id").unionByName(sized.where(F.col("c") > top).select("id"))
    certain = kept(certain.distinct(), "certain")
    small = sized.where(F.col("c") <= top).join(bounded_broadcast(certain).withColumn("sure", F.lit(True)), "id", "left")
    return certain, small.withColumn("sure", F.coalesce("sure", F.lit(False)))


def settled_by_keys(pairs: DataFrame, top: int) -> tuple[DataFrame, DataFrame]:
    """(ids that are in the core of ``top`` for certain, edges (u, v) of all others) of the graph that ``_sharing`` makes of
    distinct (key, id). The ids of a key are a clique: of more than ``top`` ids, all are in that core. Another id shares only
    keys of at most ``top`` ids, so its edges are few, and edges between certain ids are not made."""
    certain, small = _settled(pairs, top)
    return certain, _meeting(small, ["key"], max(top, 1), "sure").where("not (sure_u and sure_v)").select("u", "v").distinct()


class KeyGroups:
    """The graph of ``settled_by_keys`` without its edges: the ids of each small key as one row, certain ones apart."""

    def __init__(self, pairs: DataFrame, top: int, repeated: bool = False):
        self.certain, small = (_settled_rows if repeated else _settled)(pairs, top)
        ids = lambda sure: F.collect_list(F.when(F.col("sure") == sure, F.col("id")))
        self.groups = kept(small.groupBy("key").agg(ids(False).alias("open"), ids(True).alias("certain")).where(F.size("open") > 0).select("open", "certain"), "groups")

    def degrees(self) -> DataFrame:
        """(id, deg) of the ids that aren't certain. A key's ids go with each of them, so what is shuffled grows with keys' ids."""
        mine = self.groups.select(F.explode("open").alias("src"), F.concat("open", "certain").alias("ids")).repartition("src")
        edges = mine.select("src", F.explode("ids").alias("dst")).where("src <> dst").distinct()
        return edges.groupBy(F.col("src").alias("id")).agg(F.count(F.lit(1)).alias("deg"))

    def edges_of(self, ids: DataFrame) -> DataFrame:
        """(src, dst): edges from the vertices ``ids`` (src) to others that aren't certain."""
        mine = self.groups.select(F.explode("open").alias("src"), "open").join(ids, "src", "left_semi")
        return mine.select("src", F.explode("open").alias("dst")).where("src <> dst").distinct()


class KeyedGraph:
    """The graph of ids that share a key, without its edges: the ids of each key as one row, and few edges (u, v) laid over them,
    added or taken away. Edges are made of the vertices that are asked for alone; those of ``cover`` are stored."""

    def __init__(self, groups: DataFrame, *, ends: DataFrame | None = None, covered: tuple[DataFrame, DataFrame] | None = None, plus: DataFrame | None = None, minus: DataFrame | None = None):
        self.groups, self.covered, self.plus, self.minus = groups, covered, plus, minus
        self.ends = kept(KeyGroups.degrees(self), "ends") if ends is None else ends

    @staticmethod
    def of(rows: DataFrame, least: int) -> KeyedGraph | None:
        """The graph of (key, id), repeats allowed; None if its keys have up to ``least`` pairs, or one has more ids than a block."""
        rows = rows.where("key is not null and id is not null")
        pairs, most = rows.groupBy("key").agg(F.count(F.lit(1)).alias("c")).agg(F.sum(F.expr("c * (c - 1) div 2")), F.max("c")).first()
        if (pairs or 0) <= least or most > FANOUT_BLOCK:
            return None
        ids = rows.repartition("key").groupBy("key").agg(F.collect_set("id").alias("open")).where(F.size("open") > 1)
        none = F.array().cast(f"array<{rows.schema['id'].dataType.simpleString()}>")
        return KeyedGraph(kept(ids.select("open", none.alias("certain")), "groups"))

    def cover(self, ids: DataFrame) -> KeyedGraph:
        """This graph with the edges of ``ids`` stored, as its keys give them."""
        ids = kept(ids.select("id"), "covered")
        edges = kept(KeyGroups.edges_of(self, bounded_broadcast(ids, COVERED).withColumnRenamed("id", "src")), "cover")
        return KeyedGraph(self.groups, ends=self.ends, covered=(ids.withColumnRenamed("id", "src"), edges), plus=self.plus, minus=self.minus)

    def degrees(self) -> DataFrame:
        """(id, deg) of all vertices with an edge."""
        out = self.ends
        for edges, sign in ((self.plus, 1), (self.minus, -1)):
            if edges is not None:
                more = mirror(edges).groupBy(F.col("src").alias("id")).agg((F.lit(sign) * F.count(F.lit(1))).alias("deg"))
                out = out.unionByName(more)
        return out if out is self.ends else out.groupBy("id").agg(F.sum("deg").alias("deg")).where("deg > 0")

    def edges_of(self, ids: DataFrame) -> DataFrame:
        """(src, dst): edges from the vertices ``ids`` (src)."""
        if self.covered is None:
            out = KeyGroups.edges_of(self, ids)
        else:
            covered, edges = self.covered
            out, rest = edges.join(ids, "src", "left_semi"), ids.join(covered, "src", "left_anti")
            if not rest.isEmpty():
                rest = kept(rest, "uncovered")
                out = out.unionByName(KeyGroups.edges_of(self, bounded_broadcast(rest, COVERED)))
        if self.minus is not None:
            out = out.join(bounded_broadcast(mirror(self.minus)), ["src", "dst"], "left_anti")
        return out if self.plus is None else out.unionByName(mirror(self.plus).join(ids, "src", "left_semi"))

    def changed(self, net: DataFrame) -> KeyedGraph:
        """The graph after net changes (op, u, v): inserts of edges that it lacks, deletes of those that it has."""
        sides = {}
        for op, mine, other in (("I", self.plus, self.minus), ("D", self.minus, self.plus)):
            rows, back = (net.where(F.col("op") == x).select("u", "v") for x in (op, "D" if op == "I" else "I"))
            rows = rows if other is None else rows.join(other, ["u", "v"], "left_anti")
            rows = rows if mine is None else rows.unionByName(mine.join(back, ["u", "v"], "left_anti"))
            sides[op] = kept(rows, "laid")
        return KeyedGraph(self.groups, ends=self.ends, covered=self.covered, plus=sides["I"], minus=sides["D"])

    def without(self, edges: DataFrame) -> KeyedGraph:
        return self.changed(edges.select(F.lit("D").alias("op"), "u", "v"))


def edges_of(edges: DataFrame | KeyGroups | KeyedGraph, ids: DataFrame) -> DataFrame:
    """(src, dst): edges from the vertices ``ids`` (src)."""
    return edges.join(ids, "src", "left_semi").select("src", "dst") if isinstance(edges, DataFrame) else edges.edges_of(ids)


def copurchase_rows(lineitem: DataFrame) -> DataFrame:
    """(key, id), with repeats: orders and their parts."""
    return lineitem.select(F.col("l_orderkey").alias("key"), F.col("l_partkey").alias("id")).where("key is not null")


def copurchase_keys(lineitem: DataFrame) -> DataFrame:
    """(key, id): orders and their parts."""
    return copurchase_rows(lineitem).distinct()


def copurchase_edges(lineitem: DataFrame, max_fanout: int | None = None) -> DataFrame:
    """Parts in one order."""
    return _sharing(copurchase_keys(lineitem), max_fanout)


def _bipartite(left: str, right: str) -> list[Column]:
    return [F.least(2 * F.col(left), 2 * F.col(right) + 1).alias("u"), F.greatest(2 * F.col(left), 2 * F.col(right) + 1).alias("v")]


def part_supplier_edges(lineitem: DataFrame) -> DataFrame:
    return lineitem.select(*_bipartite("l_partkey", "l_suppkey")).distinct()


def customer_part_edges(orders: DataFrame, lineitem: DataFrame) -> DataFrame:
    rows = lineitem.select("l_orderkey", "l_partkey").join(orders.select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))
    return rows.select(*_bipartite("o_custkey", "l_partkey")).distinct()


def user_coactivity_rows(events: DataFrame, minutes: int = 10, own: Iterable[str] = ()) -> DataFrame:
    """The rows of ``user_coactivity_keys``, with repeats."""
    bucket = F.floor(F.unix_seconds(F.col("ts").cast("timestamp")) / (60 * minutes))
    rows = events.select(*own, F.struct(bucket.alias("b"), F.col("event_type").alias("e")).alias("key"), F.col("user_id").alias("id"))
    return rows.where("key.b is not null and key.e is not null and id is not null")


def user_coactivity_keys(events: DataFrame, minutes: int = 10, own: Iterable[str] = ()) -> DataFrame:
    """(own..., key, id): users and the types of their events, each in a bucket of time."""
    rows = user_coactivity_rows(events, minutes, own)
    # a task's ids of a key are sent as one row, for each of some parts of them, so that a hot key is many groups
    parts = rows.groupBy(*own, "key", F.pmod(F.xxhash64("id"), F.lit(KEY_PARTS)).alias("part")).agg(F.collect_set("id").alias("ids"))
    return parts.select(*own, "key", F.explode("ids").alias("id"))


def user_coactivity_edges(events: DataFrame, minutes: int = 10, max_fanout: int | None = None, own: Iterable[str] = ()) -> DataFrame:
    """Users with an event of one type in one bucket of time; one graph for each value of the columns ``own``."""
    return _sharing(user_coactivity_keys(events, minutes, own), max_fanout, own=own)


def user_range_edges(events: DataFrame, seconds: int) -> DataFrame:
    """Users with events of one type within ``seconds``: buckets of that width, each event sent to its own
    and the next one, and the distance tested after the equi-join."""
    base = events.select("user_id", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("t"))
    base = base.withColumn("b", F.floor(F.col("t") / (seconds * 1_000_000)))
    other = base.select(F.col("user_id").alias("v"), F.col("event_type").alias("e2"), F.col("t").alias("t2"), F.explode(F.array(F.col("b") - 1, F.col("b"), F.col("b") + 1)).alias("b2"))
    near = base.join(other, (base.b == other.b2) & (base.event_type == other.e2)).where((F.col("user_id") < F.col("v")) & (F.abs(F.col("t") - F.col("t2")) <= seconds * 1_000_000))
    return near.select(F.col("user_id").alias("u"), "v").distinct()


def user_property_edges(events: DataFrame) -> DataFrame:
    """Users and the values of props.k."""
    rows = events.select("user_id", F.from_json("props", "k BIGINT")["k"].alias("k")).where("k is not null")
    return rows.select(*_bipartite("user_id", "k")).distinct()


def page_path_edges(pages: DataFrame) -> DataFrame:
    """Pages (p:) and the paths they link to (h:)."""
    paths = F.explode(F.array_distinct(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))))
    rows = pages.select(F.concat(F.lit("p:"), F.col("page_id").cast("string")).alias("p"), paths.alias("h"))
    return canonical(rows.select("p", F.concat(F.lit("h:"), "h").alias("h")), "p", "h")


def embedding_neighbour_edges(embeddings: DataFrame, n: int = 10, cells: int = 1, block: int = 8000) -> DataFrame:
    """Each vector's ``n`` nearest by cosine, made symmetric. With ``cells`` 1, exactly: the vectors are dealt to blocks of
    about ``block``, each two blocks meet in a group of their own as matrices, each group keeps the ``n`` best of a vector, and
    the best of these are kept. All vectors are compared with all, so for large tables take more ``cells``: vectors are then
    compared only within cells given by the signs of their first coordinates, which trades recall for work."""
    bits = max(0, cells.bit_length() - 1)
    cell = F.lit(0)
    for i in range(bits):
        cell = cell * 2 + (F.get("embedding", F.lit(i)) > 0).cast("int")
    blocks = max(1, -(-embeddings.count() // (block * (1 << bits))))
    base = embeddings.where("vec_id is not null").select(F.col("vec_id").alias("id"), F.col("embedding").alias("e"), cell.alias("cell"), F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).cast("int").alias("mine"))
    others = F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))
    a = base.select("id", "e", "cell", F.col("mine").alias("i"), others.alias("j"))
    b = base.select("id", "e", "cell", others.alias("i"), F.col("mine").alias("j"))
    keys, kind = ["cell", "i", "j"], base.schema["id"].dataType.simpleString()
    scored = a.groupBy(keys).cogroup(b.groupBy(keys)).applyInArrow(lambda x, y: nearest(x, y, n), f"a {kind}, b {kind}, s bigint")
    best = F.row_number().over(Window.partitionBy("a").orderBy(F.desc("s"), "b"))
    return scored.withColumn("r", best).where(F.col("r") <= n).select(F.least("a", "b").alias("u"), F.greatest("a", "b").alias("v")).distinct()


def keyed_edges(edges: DataFrame, key: str = "view_key") -> DataFrame:
    """Many graphs as one: the key goes into the vertices' names, so all of them are built and kept fresh together and none
    of them is one task. ``split_key`` takes names apart again."""
    name = lambda c: F.concat_ws(KEY_MARK, key, F.col(c).cast("string")).alias(c)
    return edges.select(name("u"), name("v"))


def split_key(vertices: DataFrame, key: str = "view_key") -> DataFrame:
    """(key, id, ...) of vertices named by ``keyed_edges``."""
    cut = F.split("id", f"\\{KEY_MARK}", 2)
    return vertices.select(cut[0].alias(key), cut[1].alias("id"), *[c for c in vertices.columns if c != "id"])
