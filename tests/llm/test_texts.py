"""Decontamination, substring and line removal, joins, fingerprints, HTML and toxicity against brute force."""

import hashlib
import itertools
import re
import time
import zlib
from collections import Counter, defaultdict

import llm_data
import numpy as np
import pyarrow as pa
import pytest
import xxhash
from pyspark.sql import functions as F

from kshell.llm import common, decontamination, html_text, jaccard_join, line_dedup, shingles, substring_dedup, toxicity, winnowing

LOW = str.maketrans({chr(65 + i): chr(97 + i) for i in range(26)})
WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
RUN = re.compile(r"[^\x20\x09-\x0D]+")


def bench_frame(spark):
    words = llm_data.rows()[7][1].split()
    items = [(1, " ".join(words[3:30])), (2, "TWO words"), (3, None), (4, ""), (5, "never seen anywhere at all"), (10, " ".join(words[20:31])), (10, " ".join(words[20:31]))]
    return spark.createDataFrame(items, "item_id bigint, text string"), items


def brute_hits(rows, items, window=10):
    out = []
    for doc_id, text, *_ in rows:
        w, hit, found = WORD.findall((text or "").translate(LOW)), set(), set()
        for item, passage in items:
            p = WORD.findall((passage or "").translate(LOW))
            k = min(window, len(p))
            for s in range(max(0, len(p) - k + 1) if k else 0):
                for i in range(len(w) - k + 1):
                    if w[i : i + k] == p[s : s + k]:
                        hit |= set(range(i, i + k))
                        found.add(str(item))
        out.append((doc_id, len(w), len(hit), tuple(sorted(found)), bool(hit)))
    return Counter(out)


@pytest.mark.parametrize("lists", [1, 2, 3])
def test_decontamination(spark, lists):
    bench, items = bench_frame(spark)
    rows = decontamination.decontaminate(llm_data.frame(spark), bench, 10, lists).collect()
    assert Counter((r["doc_id"], r["n_words"], r["n_hit"], tuple(r["items"]), r["contaminated"]) for r in rows) == brute_hits(llm_data.rows(), items)


def test_decontamination_drops(spark):
    bench, items = bench_frame(spark)
    docs = llm_data.frame(spark)
    kept = decontamination.drop_contaminated(docs, bench)
    bad = {x[0] for x in brute_hits(llm_data.rows(), items) if x[4]}
    assert kept.columns == docs.columns
    assert Counter(r["doc_id"] for r in kept.collect()) == Counter(x[0] for x in llm_data.rows() if x[0] not in bad)
    none = spark.createDataFrame([], "item_id bigint, text string")
    assert decontamination.drop_contaminated(docs, none).count() == docs.count()
    assert decontamination.decontaminate(llm_data.empty(spark), bench).count() == 0


def test_proximity_and_full_index(spark):
    docs = spark.createDataFrame([(1, "a x b y c"), (2, "c b a"), (3, "a b"), (4, "a q q q q q b c")], "doc_id bigint, text string")
    items = decontamination.phrases(spark.createDataFrame([(9, "a b c")], "item_id bigint, text string"))
    index = decontamination.build_index(docs)
    items = items.selectExpr("*", "xxhash64(word) as term")
    assert {r["doc_id"] for r in decontamination.proximity_matches(index, items, 5).collect()} == {1, 2}
    assert [r["doc_id"] for r in decontamination.phrase_matches(index, items, 10).collect()] == []


def brute_repeats(rows, window=35):
    cut = [RUN.findall(x[1] or "") for x in rows]
    seen = Counter(tuple(w[i : i + window]) for w in cut for i in range(len(w) - window + 1))
    out = []
    for x, w in zip(rows, cut, strict=True):
        gone = {j for i in range(len(w) - window + 1) if seen[tuple(w[i : i + window])] > 1 for j in range(i, i + window)}
        out.append((x[0], len(w), len(gone), " ".join(t for i, t in enumerate(w) if i not in gone)))
    return Counter(out)


@pytest.mark.parametrize(("window", "k"), [(35, 10), (6, 3), (4, 4)])
def test_substrings(spark, window, k):
    got = Counter(map(tuple, substring_dedup.remove_repeats(llm_data.frame(spark), window, k).collect()))
    assert got == brute_repeats(llm_data.rows(), window)


def test_substrings_empty(spark):
    assert substring_dedup.remove_repeats(llm_data.empty(spark)).count() == 0


def test_substrings_free_their_shuffles(spark):
    """Shuffle files of steps whose results are stored go when the step ends, not when the driver's garbage is collected."""
    disk = spark.sparkContext._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager()

    def files():
        found = disk.getAllFiles()
        return {name for i in range(found.size()) if (name := found.apply(i).getName()).startswith("shuffle_")}

    before = files()
    cut = substring_dedup.remove_repeats(llm_data.frame(spark), 5, 2)
    until = time.time() + 10  # they are deleted in the background
    while files() - before and time.time() < until:
        time.sleep(0.1)
    assert not files() - before
    assert spark.conf.get("spark.sql.classic.shuffleDependency.fileCleanup.enabled") == "false"
    assert Counter(map(tuple, cut.collect())) == brute_repeats(llm_data.rows(), 5)


def test_sliding_least():
    r = np.random.default_rng(1)
    for w in range(1, 9):
        x = r.integers(0, 5, 40).astype(np.uint64) << np.uint64(60)
        want = [max(range(i, i + w), key=lambda j: (-int(x[j]), j)) for i in range(40 - w + 1)]
        assert substring_dedup.sliding_least(x, w).tolist() == want


def test_span_hashes_do_not_depend_on_place():
    words = np.arange(1, 60, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    twice = np.concatenate([words[7:20], words])
    p, q = substring_dedup.Prefix(words), substring_dedup.Prefix(twice)
    assert p.span(np.array([7]), np.array([20])) == q.span(np.array([0]), np.array([13])) == q.span(np.array([20]), np.array([33]))


def test_lines(spark):
    rows = [(i, "top\nown %d\n top \t\n" % i, "h" if i < 30 else None) for i in range(40)] + [(90, None, "h"), (91, "", "h"), (92, "top", "few"), (93, "x", "few")]
    pages = spark.createDataFrame(rows, "doc_id bigint, text string, source string")
    got = {r["own"]["doc_id"]: (r["text"], r["lines"], r["dropped"]) for r in line_dedup.cut_lines(pages, ratio=0.5, min_pages=5).collect()}
    assert got[0] == ("own 0\n", 4, 2)
    assert got[35] == ("own 35\n", 4, 2)
    assert got[90] == (None, 0, 0) and got[91] == ("", 1, 0) and got[92] == ("top", 1, 0)
    assert line_dedup.drop_boilerplate(pages.limit(0)).count() == 0


def test_lines_beyond_a_broadcast(spark, monkeypatch):
    """Pages that meet their host's lines in salted tasks lose the same ones."""
    pages = llm_data.frame(spark)
    want = sorted((r["own"]["doc_id"], r["text"] or "", r["dropped"]) for r in line_dedup.cut_lines(pages).collect())
    monkeypatch.setattr(common, "small", lambda df, *_: df)
    assert sorted((r["own"]["doc_id"], r["text"] or "", r["dropped"]) for r in line_dedup.cut_lines(pages).collect()) == want
    assert any(x[2] for x in want)


NAMES = "_id _row _host _known _keys _kept _lines _dropped _score _predicted _n _salt own host keys n salt part known kept lines dropped id gone again score predicted bad_id bad_row row component rep".split()


def test_clashing_columns(spark):
    """Columns of any name come out of the filtering operators as they went in."""
    import corpus_pipeline

    rows = [(i, f"shared line\nown text number {i} of a host with some words", "en", "s", 1) for i in range(6)]
    rows += [(6, rows[5][1], "en", "s", 1), (-1, "stands alone", "en", "t", 1), (None, "without a number", "en", "t", 1), (None, None, None, None, None)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string, n_chars bigint")
    plain = docs.select("*", *[F.concat(F.lit(f"{c} "), F.coalesce(F.col("doc_id").cast("string"), F.lit("none"))).alias(c) for c in NAMES])
    model = toxicity.fit(*toxic_texts(0, 200))
    bench, _ = bench_frame(spark)
    for run in (lambda d: corpus_pipeline.drop_boilerplate_lines(spark, d, ""), lambda d: toxicity.drop_toxic(d, model), jaccard_join.keep_one, lambda d: decontamination.drop_contaminated(d, bench)):
        out = run(plain)
        assert out.dtypes == plain.dtypes
        got, want = out.collect(), Counter((r["doc_id"], r["text"], r["n_chars"]) for r in run(docs).collect())
        assert Counter((r["doc_id"], r["text"], r["n_chars"]) for r in got) == want
        for r in got:
            assert all(r[c] == f"{c} {'none' if r['doc_id'] is None else r['doc_id']}" for c in NAMES)
    lines = corpus_pipeline.drop_boilerplate_lines(spark, docs, "").collect()
    assert all(r["text"] is None or "shared" not in r["text"] for r in lines) and len(lines) == len(rows)
    assert Counter(r["doc_id"] for r in jaccard_join.keep_one(docs).collect()) == Counter([*range(6), -1, None, None])


def test_substrings_without_ids(spark):
    """-1 is an id like others, and rows without one are told apart by their texts."""
    same = " ".join(f"w{i}" for i in range(40))
    docs = spark.createDataFrame([(-1, "a " + same), (None, same + " b"), (None, "c"), (7, None)], "doc_id bigint, text string")
    got = sorted(((r["doc_id"], r["n_words"], r["n_removed"], r["kept"]) for r in substring_dedup.remove_repeats(docs).collect()), key=str)
    assert got == sorted([(-1, 41, 40, "a"), (None, 41, 40, "b"), (None, 1, 0, "c"), (7, 0, 0, "")], key=str)


def test_lines_of_small_hosts(spark):
    import corpus_pipeline

    rows = [(i, "footer\nown %d" % i, "en", host, 0) for host, first, n in (("nine", 0, 9), ("three", 20, 3), ("two", 30, 2)) for i in range(first, first + n)]
    rows += [(100 + i, ("share\n" if i < 9 else "") + "own %d" % i, "en", "fifty", 0) for i in range(50)]  # 18 %
    rows += [(200 + i, ("rare\n" if i < 4 else "") + "own %d" % i, "en", "forty", 0) for i in range(40)]  # not above 10 %
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string, n_chars bigint")
    got = {r["doc_id"]: r["text"] for r in corpus_pipeline.drop_boilerplate_lines(spark, docs, "").collect()}
    gone = {"nine": "footer\n", "three": "footer\n", "fifty": "share\n"}
    assert got == {i: text.removeprefix(gone.get(host, "-")) for i, text, _, host, _ in rows}


def brute_components(rows, k=3):
    sets = {}
    for x in rows:
        w = RUN.findall((x[1] or "").translate(LOW))
        sets[x[0]] = frozenset(tuple(w[i : i + k]) for i in range(len(w) - k + 1)) if len(w) >= k else frozenset([tuple(w)] if w else [])
    up = {i: i for i in sets}

    def root(i):
        while up[i] != i:
            i = up[i]
        return i

    for a, b in itertools.combinations(sorted(sets), 2):
        if sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 90 * len(sets[a] | sets[b]):
            x, y = sorted((root(a), root(b)))
            up[y] = x
    return {i: (len(sets[i]), root(i)) for i in sets}


def many_near():
    r = np.random.default_rng(11)
    base = ["w%d" % i for i in r.integers(0, 5000, 300)]
    out = []
    for _ in range(40):  # a group whose members are near the threshold to each other
        copy = list(base)
        for i in r.integers(0, 300, int(r.integers(1, 7))):
            copy[i] = "e%d" % r.integers(0, 10**6)
        out.append(" ".join(copy))
    return out


def test_join(spark):
    rows = llm_data.rows(many_near())
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in jaccard_join.join_components(llm_data.frame(spark, many_near())).collect()}
    assert got == brute_components(rows)


def test_join_needs_few_jobs(spark):
    """Every shuffle is a job, and costs a round of tasks on each partition however few rows it has."""
    sc = spark.sparkContext
    sc.setJobGroup("jobs-of-a-join", "")
    try:
        jaccard_join.join_components(llm_data.frame(spark, many_near())).collect()
    finally:
        sc.setLocalProperty("spark.jobGroup.id", None)
    jobs = len(sc.statusTracker().getJobIdsForGroup("jobs-of-a-join"))
    assert jobs < 150


def test_join_keeps_one(spark):
    docs = llm_data.frame(spark)
    kept = jaccard_join.keep_one(docs)
    assert kept.columns == docs.columns
    want = {i for i, (_, c) in brute_components(llm_data.rows()).items() if i == c}
    assert sorted(r["doc_id"] for r in kept.collect()) == sorted(want)
    assert jaccard_join.keep_one(llm_data.empty(spark)).count() == 0


def brute_links(rows, k, t):
    """Pairs of doc_ids (smaller first) any of whose texts link."""
    out = set()
    sets = []
    for x in rows:
        w = RUN.findall((x[1] or "").translate(LOW))
        sets.append((x[0], frozenset(tuple(w[i : i + k]) for i in range(len(w) - k + 1)) if len(w) >= k else frozenset([tuple(w)] if w else [])))
    for (i, a), (j, b) in itertools.combinations(sets, 2):
        if i != j and a and b and t[1] * len(a & b) >= t[0] * len(a | b):
            out.add((min(i, j), max(i, j)))
    return out


def reached(rows, links):
    up = {x[0]: x[0] for x in rows}

    def root(i):
        while up[i] != i:
            i = up[i]
        return i

    for a, b in sorted(links):
        x, y = sorted((root(a), root(b)))
        up[y] = x
    return {i: root(i) for i in up}


def farther_near():
    """Copies with one changed word in about 50: linked by five words and 0.8, not by three and 0.9."""
    r = np.random.default_rng(12)
    out = []
    for g in range(4):
        base = ["g%d_%d" % (g, i) for i in range(200)]
        out.append(" ".join(base))
        for c in range(3):
            copy = list(base)
            for i in r.choice(np.arange(8, 192, 8), 4, replace=False):
                copy[i] = "c%d_%d" % (c, i)
            out.append(" ".join(copy))
    return out


@pytest.mark.parametrize(("k", "t"), [(5, (80, 100)), (2, (1, 2))])
def test_join_of_other_thresholds(spark, k, t):
    rows = llm_data.rows(many_near() + farther_near())
    got = {r["doc_id"]: r["component_id"] for r in jaccard_join.join_components(llm_data.frame(spark, many_near() + farther_near()), k=k, t=t).collect()}
    want = reached(rows, brute_links(rows, k, t))
    assert got == want and want != {i: c for i, (_, c) in brute_components(rows).items()}


def test_pipeline_drops_farther_copies(spark):
    import corpus_pipeline

    rows = llm_data.rows(farther_near())
    kept = corpus_pipeline.drop_near_copies(spark, llm_data.frame(spark, farther_near()), "")
    want = reached(rows, brute_links(rows, 5, (80, 100)))
    assert sorted(r["doc_id"] for r in kept.collect()) == sorted(i for i, c in want.items() if i == c)
    assert len(want) - len(set(want.values())) > len(want) - len({c for _, c in brute_components(rows).values()})


@pytest.mark.parametrize(("k", "t"), [(3, (90, 100)), (5, (80, 100))])
def test_every_link(spark, monkeypatch, k, t):
    monkeypatch.setattr(jaccard_join, "LINK_BLOCK", 16)
    monkeypatch.setattr(jaccard_join, "COLUMNS", 100)
    extra = many_near() + farther_near()
    rows = llm_data.rows(extra)
    want = brute_links(rows, k, t)
    docs = llm_data.frame(spark, extra)
    pairs = [tuple(r) for r in jaccard_join.linked_pairs(docs, k, t).collect()]
    assert sorted(pairs) == sorted(want)
    n = Counter(i for pair in want for i in pair)
    got = jaccard_join.join_links(docs, k, t).collect()
    assert len(got) == len(rows) and {r["doc_id"]: r["n_links"] for r in got} == {x[0]: n[x[0]] for x in rows}
    assert max(n.values()) > 16  # more than a block


def test_links_of_several_texts(spark):
    texts = farther_near()
    rows = [(1, texts[0]), (2, texts[4]), (3, texts[0]), (3, texts[4]), (4, texts[1]), (5, texts[5]), (5, texts[1]), (6, texts[8]), (7, texts[9]), (8, None)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string")
    n = Counter(i for pair in brute_links(rows, 5, (80, 100)) for i in pair)
    got = jaccard_join.join_links(docs, 5, (80, 100)).collect()
    assert Counter((r["doc_id"], r["n_links"]) for r in got) == Counter((i, n[i]) for i, _ in rows)


def test_signature_tree_loses_nothing():
    r = np.random.default_rng(2)
    base = r.integers(0, 2**63, 200, dtype=np.uint64)
    sets = []
    for _ in range(90):
        s = base.copy()
        s[r.integers(0, 200, int(r.integers(0, 25)))] = r.integers(0, 2**63, 1, dtype=np.uint64)
        sets.append(np.unique(s[: int(r.integers(150, 200))]))
    bits = np.stack([jaccard_join.narrowed(jaccard_join.bitmap(s), 1024) for s in sets])
    tree = jaccard_join.SignatureTree(bits, np.array([len(s) for s in sets]), np.arange(90))
    found = {tuple(sorted((int(a), int(b)))) for x, y in tree.pairs(tree) for a, b in zip(x, y, strict=True)}
    for a, b in itertools.combinations(range(90), 2):
        both = len(np.intersect1d(sets[a], sets[b]))
        if 100 * both >= 90 * (len(sets[a]) + len(sets[b]) - both):
            assert (a, b) in found


def test_shingles_match_words():
    texts = pa.array(["A b\tc D", "a B C d", "x", "", "x y"], pa.large_string())
    a, b, x, none, xy = shingles.shingle_sets(texts)
    assert (a == b).all() and len(a) == 2 and len(x) == len(xy) == 1 and len(none) == 0


def brute_winnow(text, k=3, w=8):
    """[(place, hash)] by trying every window."""
    units = re.findall(r"(?<![^ \t\n\x0b\f\r])[^ \t\n\x0b\f\r]{1,24}(?![^ \t\n\x0b\f\r])|[^ \t\n\x0b\f\r]", text or "")
    if len(text or "") <= 48:
        units = re.findall(r"[^ \t\n\x0b\f\r]", text or "")
    each = [xxhash.xxh64_intdigest(u, seed=42) for u in units]
    turn = lambda x, n: ((x << n) | (x >> (64 - n))) & (2**64 - 1)
    grams = []
    for i in range(max(len(each) - k + 1, min(len(each), 1))):
        now = 0
        for j, x in enumerate(each[i : i + k]):
            now ^= turn(x, k - 1 - j)
        grams.append(now)
    n = len(grams)
    width = next((v for v in (1, 2, 4) if n <= 2 * w * v), w)
    chosen = set()
    for i in range(max(n - width + 1, min(n, 1))):
        at = range(i, min(i + width, n))
        chosen.add(min(at, key=lambda p: (grams[p] >> 32, -p)))
    return [(p, grams[p]) for p in sorted(chosen)]


def dice(a, b):
    a, b = {h for _, h in a}, {h for _, h in b}
    return 1.0 if not a and not b else 2 * len(a & b) / (len(a) + len(b))


def test_winnowing(spark):
    """Fingerprints, edited texts and likenesses against brute force."""
    rows = [*winnowing.edited_fingerprints(llm_data.frame(spark)).collect()]
    assert len(rows) == len(llm_data.rows())
    texts = {x[0]: x[1] or "" for x in llm_data.rows()}
    order = sorted(texts, reverse=True)
    after = dict(zip(order, order[1:] + order[:1], strict=True))
    text_of = lambda found: " ".join(f"{p}:{h:X}" for p, h in found)
    for r in rows:
        t, n = texts[r["doc_id"]], texts[after[r["doc_id"]]]
        cut = len(t) // 3
        edited = t[: len(t) - cut] + n[:cut]
        assert r["n_chars"] == len(t)
        assert r["edited_sha256"] == hashlib.sha256(edited.encode()).hexdigest()
        mine, other = brute_winnow(t), brute_winnow(edited)
        assert (r["fingerprint"], r["edited_fingerprint"]) == (text_of(mine), text_of(other))
        assert r["near_edited"] == pytest.approx(dice(mine, other)) and r["near_next"] == pytest.approx(dice(mine, brute_winnow(n)))
    assert winnowing.edited_fingerprints(llm_data.empty(spark)).count() == 0


def test_winnowing_of_passages_in_other_places(spark):
    """A passage of a script without spaces shares its hashes wherever it begins; rows without doc_id are reported."""
    passage = "".join(chr(0x4E00 + i * 37 % 5000) for i in range(200))
    docs = spark.createDataFrame([(1, passage), (2, "〇" * 3 + passage), (None, "no number here but some words")], "doc_id bigint, text string")
    found = winnowing.with_fingerprint(docs.where("text is not null"), "text", "f").select("doc_id", winnowing.hashes("f").alias("h")).collect()
    a, b = ({*r["h"]} for r in sorted((r for r in found if r["doc_id"]), key=lambda r: r["doc_id"]))
    assert len(a & b) > 0.8 * len(a)
    assert len(winnowing.edited_fingerprints(docs).collect()) == 3


def test_winnowing_guarantee(spark):
    r = np.random.default_rng(4)
    shared = ["s%d" % i for i in range(10)]  # w + k - 1 units
    texts = [" ".join([f"{c}{i}" for i in range(int(r.integers(5, 40)))] + shared + [f"{c}x{i}" for i in range(9)]) for c in "abcdef"]
    docs = spark.createDataFrame(list(enumerate(texts)), "id int, text string")
    found = [set(x["h"]) for x in winnowing.with_fingerprint(docs, "text", "f").select(winnowing.hashes("f").alias("h")).collect()]
    assert all(a & b for a, b in itertools.combinations(found, 2))


PAGE = """<!DOCTYPE html><html><head><title>T</title><style>p{}</style><script>var t="</p>";</script></head><body>
<header class=site><a href=/>Site</a></header><nav><ul><li><a href="/a">Menu one</a></li><li><a href="/b">Menu two</a></li></ul></nav>
<div class="cookie-notice">We use cookies.</div><article><h1>Title &amp; more</h1><p>First   paragraph,
with words.<p>Second &#8212; one <b>bold<br>text</b>.<div class="ad">Buy this now.</div><p>Third, the last.</p></article>
<div id="comments"><p>I do not agree, not at all, with this.</p></div><aside>Related things.</aside>
<form><label>Name</label></form><!-- hidden --><footer>(c) us</footer>"""


def test_html():
    assert html_text.main_text(PAGE) == "Title & more First paragraph, with words. Second — one bold text. Third, the last."
    assert html_text.main_text(None) == html_text.main_text("") == html_text.main_text("<script>x") == ""
    assert html_text.main_text("<div><p>Some plain words, and some more of them.</p></div>") == "Some plain words, and some more of them."
    # formulas are text; inline adverts and what isn't shown are not
    assert html_text.main_text("<article><p>The area is <math><mi>x</mi></math> units, and no more.</p></article>") == "The area is x units, and no more."
    inline = "<article><p>A first sentence, plain. <span class=\"advert\">buy <span>now</span> here</span> A second <span>one</span>, too.</p><p hidden>Not seen, not read.</p><p style='display: none'>Nor this.</p><p>The last, of <i class=term>all</i>.</p></article>"
    assert html_text.main_text(inline) == "A first sentence, plain. A second one, too. The last, of all."
    html_text.main_text("<p" * 2000 + "<div title=\"a" + "</div>" * 500)


def test_minimum_cut_is_minimal():
    r = np.random.default_rng(9)
    for _ in range(60):
        n = int(r.integers(1, 8))
        source, sink = r.random(n).tolist(), r.random(n).tolist()
        edges = {(i, j): float(r.random()) for i in range(n) for j in range(i + 1, n) if r.random() < 0.5}
        cost = lambda side: sum(source[i] if not s else sink[i] for i, s in enumerate(side)) + sum(w for (i, j), w in edges.items() if side[i] != side[j])  # noqa: B023, E731
        best = min(cost(side) for side in itertools.product([True, False], repeat=n))
        assert cost(html_text.minimum_cut(source, sink, edges)) == pytest.approx(best)


def test_html_query(spark):
    rows = [(1, "u", PAGE), (2, None, None), (3, "u", ""), (3, "u", "")]
    got = html_text.extract(spark.createDataFrame(rows, "page_id bigint, url string, html string").selectExpr("*", "'x' as text")).collect()
    assert Counter((r["page_id"], r["n_chars"]) for r in got) == Counter([(1, len(html_text.main_text(PAGE))), (2, 0), (3, 0), (3, 0)])


def test_subsequence_kernel():
    def brute(a, b, n, decay):
        spots = lambda s: itertools.combinations(range(len(s)), n)
        return sum(decay ** (i[-1] - i[0] + j[-1] - j[0] + 2) for i in spots(a) for j in spots(b) if all(a[x] == b[y] for x, y in zip(i, j, strict=True)))

    for a, b in (("idiot", "i.d.i.o.t"), ("abcabc", "acbac"), ("aab", "b"), ("xyz", "xyz"), ("", "abc")):
        got = toxicity.kernel(toxicity.codes([a], 12)[0], toxicity.codes([b], 12)[0])[0]
        assert got == pytest.approx(brute(a, b, 3, toxicity.DECAY), abs=1e-4)


def toxic_texts(seed, n):
    r = np.random.default_rng(seed)
    insults = ["grumblefink", "snotwagon", "dreckling"]
    texts, labels = [], []
    for i in range(n):
        words = ["".join(r.choice(list("aeioustrnl"), int(r.integers(2, 9)))) for _ in range(30)]
        toxic = i % 4 == 0
        if toxic:
            word = insults[int(r.integers(0, 3))]
            words[int(r.integers(0, 30))] = word if seed == 0 or r.random() < 0.5 else ".".join(word)
        texts.append(" ".join(words))
        labels.append(int(toxic))
    return pa.array(texts, pa.large_string()), np.array(labels)


def test_toxicity_held_out():
    model = toxicity.fit(*toxic_texts(0, 400))
    texts, labels = toxic_texts(1, 200)
    p = model.probability(toxicity.pooled_features(model, texts))
    assert (p[labels == 1] >= 0.7).mean() > 0.95 and (p[labels == 0] >= 0.7).mean() < 0.02
    gapped = pa.array(["a grumxblefink here", "d r e c k l i n g", "", "nothing"], pa.large_string())
    q = model.probability(toxicity.pooled_features(model, gapped))
    assert q[0] > 0.5 and q[1] > 0.7 and q[2] < 0.3 and q[3] < 0.3


def test_toxicity_of_parted_insults():
    """Spaces and spaced punctuation put into an insult leave it what it was."""
    model = toxicity.fit(*toxic_texts(0, 400))
    score = lambda texts: model.probability(toxicity.pooled_features(model, pa.array(texts, pa.large_string())))
    for word in ("grumblefink", "snotwagon", "dreckling"):
        spaced = [f"aein {word[:i]} {word[i:]} oust" for i in range(1, len(word))]
        twice = [f"aein {word[:i]} {word[i:j]} {word[j:]} oust" for i in range(1, 5) for j in range(i + 1, len(word))]
        marked = [f"aein {mark.join(word)} oust" for mark in (" - ", "  ", " . ", " * ", "\n")]
        plain = score([f"aein {word} oust"])[0]
        assert plain >= 0.7
        assert (score(spaced + twice + marked) >= 0.7).all()
    found = toxicity.units_of(pa.array(["st upid", "i - d - i - o - t", "idi", "ot", "some st up id", "st", ""], pa.large_string()))
    rows, which, joins = toxicity.joined_words(found, ["stupid", "idiot"])
    joined = set(zip(rows, which, joins, strict=True))
    assert {(0, 0, "stupid"), (4, 0, "stupid"), (1, 1, "idiot")} <= joined and not any(i in (2, 3, 5, 6) for i, _, _ in joined)
    assert (1, "idiot") in {(int(i), found.units[u]) for i, u in zip(found.row, found.unit, strict=True)}


def test_copies_of_training_texts_count_once():
    texts = pa.array(["a copied text of some words one", "a copied text of some words two", "another one altogether", "", ""], pa.large_string())
    assert toxicity.first_copies(texts).tolist() == [True, False, True, True, True]


def test_toxicity_query(spark):
    texts, labels = toxic_texts(0, 300)
    docs = spark.createDataFrame([(i, t, "x") for i, t in enumerate(texts.to_pylist())] + [(900, None, "x"), (901, "", "x"), (902, "long " * 20000, "x"), (902, "long " * 20000, "x")], "doc_id bigint, text string, toxic string")
    marks = spark.createDataFrame([(i, int(x)) for i, x in enumerate(labels)] + [(0, int(labels[0])), (None, 1)], "doc_id bigint, toxic int")
    rows = toxicity.toxicity(docs, marks).collect()
    assert len(rows) == 304
    held = [r for r in rows if r["held_out"] and r["doc_id"] < 300]
    assert np.mean([r["predicted"] == labels[r["doc_id"]] for r in held]) > 0.97
    none = toxicity.toxicity(docs, marks.limit(0)).collect()
    assert {r["predicted"] for r in none} == {0}
    assert toxicity.toxicity(docs.limit(0), marks).count() == 0


def test_toxicity_sample(spark, monkeypatch):
    """The fit's texts are bounded in bytes, one a doc_id, and a doc_id with both labels is toxic."""
    seen = []
    monkeypatch.setattr(toxicity, "fit", lambda texts, toxic: seen.append((texts.to_pylist(), toxic.tolist())) or toxicity.Model([], np.zeros((0, 0)), np.zeros(0), 0.0, 0.0, 0.0, 0.5))
    ids = [i for i in range(200) if zlib.crc32(str(i).encode()) % 3 != 1]
    docs = spark.createDataFrame([(i, f"{i:010d}") for i in ids] + [(ids[0], "~")] * 50 + [(ids[1], None), (300, "long" * 5000), (None, "x")], "doc_id bigint, text string")
    marks = spark.createDataFrame([(i, i % 2) for i in ids] + [(ids[0], 0), (ids[0], 1), (300, 1), (None, 0)], "doc_id bigint, toxic int")
    toxicity.train(docs, marks)
    toxicity.train(docs, marks, text_bytes=500)
    (all_texts, all_marks), (few, _) = seen
    plain = [f"{i:010d}" for i in ids]
    want = [(x, int(i % 2 or i == ids[0])) for x, i in zip(plain, ids, strict=True)]
    if zlib.crc32(b"300") % 3 != 1:
        want.append(("long" * 5000, 1))
    assert list(zip(all_texts, all_marks, strict=True)) == want
    assert len(few) == 50 and set(few) <= set(plain)
