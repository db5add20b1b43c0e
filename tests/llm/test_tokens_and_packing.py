import struct
import zlib
from collections import Counter, defaultdict

import numpy as np
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from conceptbridge.llm import packing, token_counts, tokens

from . import helpers

TEXTS = [None, "", "  ", "a", "Don't we'll IT'S", "ﬁ ǅ İ ς Σ", "e\u0301 \u0301x", "a\x0bb\u00a0c\u2003d\x1ce", "1234 ½ ²", "漢字 🙂‍↔️", "<|endoftext|> #", "##x # #", "été ÉTÉ ÀÇ", "x" * 3000]


def reference():
    t = Tokenizer.from_file(tokens.vocabulary())
    t.encode_special_tokens = True
    return lambda s: t.encode(s or "", add_special_tokens=False).ids


def test_ids_equal_the_library(spark, sf):
    ref, enc = reference(), tokens.Encoder(tokens.vocabulary())
    given = [r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    html = [r.html for r in spark.read.parquet(f"{sf}/pages.parquet").collect()]
    for text in TEXTS + given + html:
        assert list(np.frombuffer(enc(text), "<u4")) == ref(text), text


def test_pack_holds_every_token_once():
    rng = np.random.default_rng(2)
    for lengths in ([], [1], [4096], [5000, 3, 1], list(rng.integers(1, 9000, 200)), [1] * 5000):
        lengths = [int(n) for n in lengths]
        spans = defaultdict(list)
        for seq in packing.pack(lengths):
            total = sum(n for _, _, n in seq)
            assert total <= 4096 and (total == 4096 or total & (total - 1) == 0)
            for d, s, n in seq:
                spans[d].append((s, n))
        for d, n in enumerate(lengths):
            at = 0
            for s, k in sorted(spans[d]):
                assert s == at and k > 0
                at += k
            assert at == n


def test_costs_are_balanced():
    rng = np.random.default_rng(3)
    lengths = [int(n) for n in rng.integers(20, 900, 3000)]
    costs = [sum(packing.cost(n) for _, _, n in seq) for seq in packing.pack(lengths) if sum(n for *_, n in seq) == 4096]
    in_order, run, load = [], 0, 0.0
    for n in lengths:  # the plain way: fill one sequence after another
        if run + n > 4096:
            in_order.append(load)
            run, load = 0, 0.0
        run, load = run + n, load + packing.cost(n)
    assert np.std(costs) / np.mean(costs) < 0.12
    assert np.std(costs) / np.mean(costs) < 0.8 * np.std(in_order) / np.mean(in_order)


def test_pieces_of_documents(spark, sf):
    ref = reference()
    for df in (spark.read.parquet(f"{sf}/documents.parquet"), helpers.clashing(helpers.awkward(spark)), helpers.awkward(spark).limit(0)):
        want = {r.doc_id: [*ref(r.text), 2] for r in df.collect()}
        rows = Counter(r.doc_id for r in df.collect())
        got = packing.pack_documents(df).collect()
        cover, sequences = defaultdict(Counter), defaultdict(list)
        for r in got:
            ids = want[r.doc_id][r.start : r.start + r.length]
            assert r.length > 0 and r.doc_tokens == len(want[r.doc_id]) and r.ids_crc32 == zlib.crc32(struct.pack(f"<{len(ids)}I", *ids))
            cover[r.doc_id].update(range(r.start, r.start + r.length))
            sequences[r.sequence_id].append((r.offset, r.length))
        assert {i: set(n.values()) for i, n in cover.items()} == {i: {n} for i, n in rows.items()}
        assert all(len(cover[i]) == len(ids) for i, ids in want.items())
        for parts in sequences.values():
            at = 0
            for offset, n in sorted(parts):
                assert offset == at
                at += n
            assert at <= 4096


def test_counts_by_scanning(spark, sf):
    ref = reference()
    for df in (spark.read.parquet(f"{sf}/documents.parquet"), helpers.clashing(helpers.awkward(spark)), helpers.awkward(spark).limit(0)):
        want = sorted(((r.doc_id, len(ref(r.text))) for r in df.collect()), key=str)
        got = token_counts.document_tokens(df).collect()
        assert sorted(((r.doc_id, r.n_tokens) for r in got), key=str) == want


def test_blocks_of_any_size_and_real_files(spark, tmp_path):
    end, want = token_counts.SEPARATOR, []
    for k, lengths in enumerate(([3, 0, 5, 1], [40], [0, 0])):
        ids = [x for n in lengths for x in [*range(n), end]]
        (tmp_path / f"f{k}.bin").write_bytes(struct.pack(f"<{len(ids)}I", *ids))
        at = 0
        for o, n in enumerate(lengths):
            want.append((f"f{k}.bin", o, at, n))
            at += n + 1
    (tmp_path / "tail.bin").write_bytes(struct.pack("<3I", 1, 2, 3))  # no document ends here
    for size in (1, 2, 3, 7, 100):
        blocks = token_counts.read_flat_files(spark, str(tmp_path), size)
        got = token_counts.count_tokens(token_counts.scan_blocks(blocks)).collect()
        assert sorted((r.file.rsplit("/", 1)[1], r.ordinal, r.start, r.n_tokens) for r in got) == sorted(want)


def test_one_file_is_read_by_many_tasks(spark, tmp_path):
    rng = np.random.default_rng(8)
    lengths = [int(n) for n in rng.integers(0, 300, 400)]
    ids = np.concatenate([np.append(rng.integers(3, 1000, n), token_counts.SEPARATOR) for n in lengths]).astype("<u4")
    (tmp_path / "one.bin").write_bytes(ids.tobytes())
    blocks = token_counts.read_flat_files(spark, str(tmp_path), 64, split_bytes=4096)
    tasks = blocks.select(F.spark_partition_id().alias("p"), "block").collect()
    assert len({r.p for r in tasks}) > 20 and sorted(r.block for r in tasks) == list(range(-(-len(ids) // 64)))
    got = token_counts.count_tokens(token_counts.scan_blocks(blocks)).orderBy("ordinal").collect()
    assert [r.n_tokens for r in got] == lengths
    whole = spark.read.format("binaryFile").load(str(tmp_path)).select("path", "content").mapInArrow(token_counts._cut(256), token_counts.BLOCKS)
    assert sorted(map(tuple, whole.collect())) == sorted(map(tuple, blocks.collect()))


def test_caches_are_bounded_by_bytes(monkeypatch):
    monkeypatch.setattr(tokens, "CACHE_BYTES", 50_000)
    enc, ref = tokens.Encoder(tokens.vocabulary()), reference()
    text = " ".join(f"word{k * 7919 % 10007} {'x' * (k % 90)}" for k in range(3000))
    assert list(np.frombuffer(enc(text), "<u4")) == ref(text)
    assert len(enc.seen) < 300 and len(enc.pieces) < 300 and max(map(len, enc.seen)) <= tokens.CACHED


def test_no_document_is_cut_while_a_sequence_has_room():
    lengths = [3000] + [1000] * 280 + [500] + [48] * 152 + [20]  # 500 fits beside 3,000 only, which costs more than the 70 others
    assert sum(lengths) == 71 * packing.CAPACITY
    pieces = [x for s in packing.pack(lengths) for x in s]
    assert sorted(pieces) == [(d, 0, n) for d, n in enumerate(lengths)]


def test_batches_are_taken_a_few_rows_at_a_time():
    import pyarrow as pa

    from conceptbridge.llm import common

    given = [pa.record_batch([pa.array(range(n))], names=["k"]) for n in (0, 1, 1200)]
    got = list(common.slices(iter(given)))
    assert [len(b) for b in got] == [1, 512, 512, 176]
    assert [k for b in got for k in b.column(0).to_pylist()] == [0, *range(1200)]
