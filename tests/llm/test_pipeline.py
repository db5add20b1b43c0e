from collections import Counter, defaultdict

import corpus_pipeline as cp
from conceptbridge.llm import language, mixing, tokens

from . import helpers
from .test_exact_dedup import brute as brute_copies
from .test_jaccard_join import brute as brute_near

STAGES = dict(cp.STAGES)


def rows(df):
    return [r.asDict() for r in df.collect()]


def test_stages_against_brute_force(spark, sf, tmp_path):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns = docs.columns

    def stage(name, df):
        STAGES[name](spark, df, sf).write.parquet(str(tmp_path / name))
        return spark.read.parquet(str(tmp_path / name))

    kept = stage("language", docs)
    assert kept.columns == columns
    have = {r["doc_id"] for r in rows(kept)}
    lettered = {r["doc_id"] for r in rows(docs) if language.trigram_counts(r["text"]) is not None}
    assert have <= lettered and len(have) >= 0.98 * len(lettered)

    single = stage("exact_dedup", kept)
    want = {i for i, keep, *_ in brute_copies([(r["doc_id"], r["text"]) for r in rows(kept)]) if i == keep}
    assert {r["doc_id"] for r in rows(single)} == want and single.columns == columns

    apart = stage("near_dedup", single)
    want = {i for i, _, c in brute_near([(r["doc_id"], r["text"]) for r in rows(single)]) if i == c}
    assert {r["doc_id"] for r in rows(apart)} == want and apart.columns == columns

    mixed = stage("mix", apart)
    assert mixed.columns == columns
    taken = {r["doc_id"]: r["taken"] for r in rows(mixing.mix(apart))}
    words = Counter()
    for r in rows(mixed):
        words[r["doc_id"]] += len(r["text"].split())
    assert {k: n for k, n in taken.items() if n} == dict(words)

    packed = stage("pack", mixed)
    ids = {r["doc_id"]: len(tokens.Encoder(tokens.vocabulary())(r["text"])) // 4 + 1 for r in rows(mixed.dropDuplicates(["doc_id", "text"]).limit(20))}
    got, sequences = defaultdict(set), Counter()
    for r in rows(packed):
        got[r["doc_id"]].add(r["doc_tokens"])
        sequences[r["sequence_id"]] += r["length"]
    assert all(n in got[i] for i, n in ids.items())
    assert max(sequences.values()) <= 4096


def test_awkward_documents(spark, tmp_path):
    helpers.awkward(spark).write.parquet(str(tmp_path / "documents.parquet"))
    out = cp.run(spark, str(tmp_path))
    awkward = helpers.awkward(spark)
    kept = {(r.doc_id, " ".join((r.text or "").split())) for r in awkward.collect() if language.trigram_counts(r.text) is not None}
    assert {r.doc_id for r in out.collect()} <= {i for i, _ in kept} and {4, 6, None} <= {r.doc_id for r in out.collect()}
    helpers.awkward(spark).limit(0).write.parquet(str(tmp_path / "none/documents.parquet"))
    assert cp.run(spark, str(tmp_path / "none")).count() == 0


def test_one_row_of_each_text_is_kept(spark, sf):
    df = helpers.docs(spark, [(1, "a b"), (1, "a b"), (1, "a  b"), (None, "a b"), (None, "b"), (None, "b"), (2, "c"), (3, "c"), (2, "d"), (3, "a b"), (3, "e")])
    out = cp.drop_exact_copies(spark, df, sf)
    assert out.schema == df.schema
    assert sorted(((r.doc_id, " ".join(r.text.split())) for r in out.collect()), key=str) == [(1, "a b"), (2, "c"), (2, "d"), (3, "e"), (None, "b")]


def test_repeated_and_null_ids_in_every_stage(spark, sf):
    base = [f"word{k}" for k in range(60)]
    a, near, other = " ".join(base), " ".join([*base[:-1], "else"]), " ".join(f"other{k}" for k in range(60))
    df = helpers.docs(spark, [(2, a), (4, near), (4, other), (None, near), (None, other + " x"), (2, a), (7, None), (None, "")])
    out = cp.drop_near_copies(spark, df, sf)
    assert out.schema == df.schema
    assert sorted(((r.doc_id, r.text) for r in out.collect()), key=str) == sorted([(2, a), (2, a), (4, other), (7, None), (None, "")], key=str)
    single = cp.drop_exact_copies(spark, df, sf)
    assert sorted(((r.doc_id, r.text) for r in single.collect()), key=str) == sorted([(2, a), (4, near), (4, other), (None, other + " x"), (7, None)], key=str)
    wide = helpers.clashing(df)
    for name, stage in cp.STAGES:
        got = stage(spark, wide, sf)
        assert name == "pack" or got.columns == wide.columns
        assert got.count() >= 3 and stage(spark, wide.limit(0), sf).count() == 0
    mixed = cp.mix_sources(spark, df, sf)
    assert sum(len(r.text.split()) for r in mixed.collect()) == sum(len((r.text or "").split()) for r in df.collect())
    assert cp.identify_language(spark, df, sf).count() == 6
    assert sum(r.length for r in cp.pack_sequences(spark, df, sf).collect()) == sum(r.doc_tokens for r in cp.pack_sequences(spark, df, sf).where("start = 0").collect())
