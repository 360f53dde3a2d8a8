"""Token files, packing and token counts against the tokenizer libraries."""

import time
import zlib
from collections import Counter, defaultdict

import llm_data
import numpy as np
import pyarrow as pa
import pytest

from kshell.llm import common, packing, token_codec, token_transducer

VOCABULARY, MODEL = "word_bpe_49k.json", "piece_bpe_32k.model"


def ids_of(texts):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(common.vocabulary_path(VOCABULARY))
    return [np.array([*t.encode(x or "", add_special_tokens=False).ids, 2], "<u4") for x in texts]


def test_codec_round_trip():
    r = np.random.default_rng(3)
    for size in (2, 300, 49408):
        ids = np.minimum(r.zipf(1.3, 70_000), size - 1).astype(np.int64)
        codec = token_codec.Codec(token_codec.scaled_frequencies(np.bincount(ids, minlength=size)))
        for n in (1, 7, 1024, 1025, 70_000):
            block = codec.encode(ids[:n], lanes=16, stride=64)
            assert (codec.decode(n, block["payload"], block["states"], 16) == ids[:n]).all()
            whole = block | {"n_tokens": n, "lanes": 16, "stride": 64}
            for c in range(1, (-(-n // 16) - 1) // 64 + 1):
                assert (codec.decode_from(whole, c) == ids[c * 64 * 16 : n]).all()


def test_frequencies():
    f = token_codec.scaled_frequencies(np.array([0, 5, 1000]))
    assert f.sum() == 1 << token_codec.SCALE_BITS and f.min() >= 1
    with pytest.raises(ValueError, match="scale"):
        token_codec.scaled_frequencies(np.zeros(5), bits=2)


def test_token_files(spark):
    docs = llm_data.frame(spark)
    got = sorted(map(tuple, token_codec.read_token_files(spark, token_codec.encode_documents(docs)).select("doc_id", "start", "n_tokens", "ids_crc32").collect()))
    want, start = [], 0
    ordered = sorted(llm_data.rows(), key=lambda x: x[0])
    for row, ids in zip(ordered, ids_of([x[1] for x in ordered]), strict=True):
        want.append((row[0], start, len(ids), zlib.crc32(ids.tobytes())))
        start += len(ids)
    assert got == sorted(want)


def test_documents_over_blocks(spark):
    docs = llm_data.frame(spark)
    tokens = token_codec.token_rows(docs, VOCABULARY)
    path = common.scratch(spark, "test-token-files")
    token_codec.write_token_files(tokens, path, token_codec.token_counts(tokens, 49408), 2, block_tokens=100)
    got = {(r["doc_id"], r["n_tokens"], r["ids_crc32"]) for r in token_codec.read_token_files(spark, path).collect()}
    assert got == {(x[0], len(i), zlib.crc32(i.tobytes())) for x, i in zip(llm_data.rows(), ids_of([x[1] for x in llm_data.rows()]), strict=True)}


def test_damage_is_found(spark):
    path = token_codec.encode_documents(llm_data.frame(spark))
    bad = spark.read.parquet(f"{path}/blocks").selectExpr("* except (payload_crc32)", "payload_crc32 + 1 as payload_crc32")
    other = common.scratch(spark, "damaged")
    bad.write.parquet(f"{other}/blocks")
    spark.read.parquet(f"{path}/table").write.parquet(f"{other}/table")
    with pytest.raises(Exception, match="checksum"):
        token_codec.read_token_files(spark, other).collect()


@pytest.mark.parametrize(("most", "group"), [(256, 16), (2, 1), (3, 2)])
def test_packing(spark, most, group):
    rows = packing.pack_documents(llm_data.frame(spark), most=most, group=group).collect()
    ids = {}
    for x, i in zip(llm_data.rows(), ids_of([x[1] for x in llm_data.rows()]), strict=True):
        ids.setdefault(x[0], []).append(i)
    by_doc, by_sequence = defaultdict(list), defaultdict(list)
    for r in rows:
        mine = ids[r["doc_id"]][0]  # repeated rows hold the same text
        assert r["doc_tokens"] == len(mine) and r["length"] > 0
        assert r["ids_crc32"] == zlib.crc32(mine[r["start"] : r["start"] + r["length"]].tobytes())
        by_doc[r["doc_id"]] += range(r["start"], r["start"] + r["length"])
        by_sequence[r["sequence_id"]].append((r["offset"], r["length"]))
    # each id of each row lies in exactly one piece
    assert {d: Counter(x) for d, x in by_doc.items()} == {d: Counter(p for i in x for p in range(len(i))) for d, x in ids.items()}
    for parts in by_sequence.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= 4096
        assert at == 4096 or at & (at - 1) == 0


def test_packer_places_by_the_rule():
    """Documents are cut only where a window is topped up, and memory is bounded by the open windows."""
    r = np.random.default_rng(8)
    for most in (8, 256):
        packer = packing.Packer(0, 4096, most)
        sizes = np.minimum(r.lognormal(6, 1.2, 3000).astype(int) + 1, 12_000)
        for i, n in enumerate(sizes.tolist()):
            packer.add(i, np.arange(n, dtype=np.int64))
            assert len(packer.open) <= most
        assert packer.ruled == int((sizes % 4096).sum())
        packer.finish()
        assert packer.cut < 0.25 * packer.ruled and not packer.open
        if most == 256:
            assert packer.cut < 0.02 * sizes.sum()
        assert sum(x[2] for x in packer.rows) == sizes.sum()
        short = Counter(x[5] for x in packer.rows)
        full = Counter()
        for x in packer.rows:
            full[x[5]] += x[2]
        assert len(short) == len(full) and sum(n < 4096 for n in full.values()) <= 12


def test_level_choice():
    # the chosen level has the least growth of the sum of squares, found by trying all
    r = np.random.default_rng(5)
    s = packing.SumOfSquares(20)
    for _ in range(400):
        size = int(r.integers(1, 20))
        best = None
        for h in range(0, 21 - size):
            if h and not s.count[h]:
                continue
            n = s.count.copy()
            n[h] -= h > 0
            if h + size < 20:
                n[h + size] += 1
            cost = int((n[1:20] ** 2).sum())
            best = cost if best is None else min(best, cost)
        before = s.count.copy()
        level, bin_id = s.place(size)
        s.put(bin_id if level else 0, level + size)
        assert int((s.count[1:20] ** 2).sum()) == best, (before, size, level)


ODD = ["", " ", "  ", " a", "a  b   c\n\n d  ", "\n", "<s>hi</s>", "日本語 x", "▁a a▁▁b", " ▁ ", "😀😀", "aaaaaaaaaaaaaaaaaaaa", "x" * 300 + " " * 37 + "y", "a\u0000b"]


@pytest.mark.parametrize("chunk", [1, 2, 5, 64, 1 << 16])
def test_transducer(chunk):
    t = token_transducer.transducer(common.vocabulary_path(MODEL))
    r = np.random.default_rng(1)
    words = np.array(["the", "a", "été", "日本語", "\n\ty", "12", "<unk>", "▁", "▁▁a", "((((", "", "aaaaaaaaaa"])
    mixed = ["".join(w + " " * int(n) for w, n in zip(r.choice(words, 30), r.choice([1, 1, 2, 3, 8, 16, 17, 33], 30), strict=True)) for _ in range(60)]
    texts = ODD + mixed + [x[1] or "" for x in llm_data.rows()]
    want = [len(x) for x in t.sp.encode(texts)]
    assert token_transducer.count_batch(t, pa.array(texts, pa.large_string()), chunk).tolist() == want


def test_long_runs_take_linear_time():
    t = token_transducer.transducer(common.vocabulary_path(MODEL))
    letters = "".join(np.random.default_rng(2).choice(list("abcdefghijklmnopqrstuvwxyz"), 100_000).tolist())
    texts = [" " * 10_000, "a" + " " * 12_345 + "b", "word  " * 50_000, letters, " " * 100_000 + letters[:10]]
    want = [len(x) for x in t.sp.encode(texts)]
    began = time.process_time()
    assert token_transducer.count_batch(t, pa.array(texts, pa.large_string())).tolist() == want
    assert token_transducer.count_batch(t, pa.array(["x" * 1_000_000], pa.large_string())).tolist() == [500_000]
    assert time.process_time() - began < 60


def test_maps_compose():
    """The scan's maps go from states to (state, count): any grouping gives the same, for any entry."""
    t = token_transducer.transducer(common.vocabulary_path(MODEL))
    text = ("ab  cd e   f" + "longer" * 3) * 5
    chunks = pa.array([text[i : i + 4] for i in range(0, len(text), 4)], pa.large_string())
    n = len(chunks)
    first, alone = np.arange(n) == 0, np.zeros(n, dtype=bool)
    _, maps = token_transducer.chunk_maps(t, chunks, first, alone)
    left = maps[1]
    for m in maps[2:]:
        left = left.then(t, m)
    tree = token_transducer.scan(t, list(maps[1:]))
    for entry in (t.start, t.spaces(1)[0], t.spaces(3)[0], t.run("▁a")[0], t.run("▁lon")[0]):
        state, total = entry, 0
        for m in maps[1:]:
            state, gain = m(t, state)
            total += gain
        assert left(t, entry) == tree(t, entry) == (state, total)
        assert total == t.run(text[4:].replace(" ", "▁"), entry)[1]
    assert any(m.to is None for m in maps) and any(m.to is not None and m.head for m in maps)


def test_token_count_query(spark):
    t = token_transducer.transducer(common.vocabulary_path(MODEL))
    got = Counter(map(tuple, token_transducer.token_counts(llm_data.frame(spark)).collect()))
    want = Counter((x[0], len((x[1] or "").encode()), n, n > 4096) for x, n in zip(llm_data.rows(), map(len, t.sp.encode([x[1] or "" for x in llm_data.rows()])), strict=True))
    assert got == want


def test_empty_tables(spark):
    docs = llm_data.empty(spark)
    assert packing.pack_documents(docs).count() == 0
    assert token_transducer.token_counts(docs).count() == 0
    assert token_codec.read_token_files(spark, token_codec.encode_documents(docs)).count() == 0
