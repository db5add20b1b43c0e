import random
import re

import numpy as np
from hypothesis import given, settings
from hypothesis import strategies as st

from conceptbridge.llm import jaccard_join as jj
from conceptbridge.llm import shingles
from conceptbridge.llm.components import connected_components

from . import helpers


def sets_of(text):
    words = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    return {tuple(words[k : k + 5]) for k in range(max(1, len(words) - 4))} if words else set()


def brute(rows):
    sets = {i: sets_of(t) for i, t in rows if i is not None}
    root = {i: i for i in sets}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    ids = sorted(sets)
    for k, i in enumerate(ids):
        for j in ids[k + 1 :]:
            a, b = sets[i], sets[j]
            if a and b and 100 * len(a & b) >= 75 * len(a | b):
                x, y = sorted((find(i), find(j)))
                root[y] = x
    return sorted(((i, len(sets_of(t)), None if i is None else find(i)) for i, t in rows), key=str)


def corpus(seed):
    """Chains of edited copies over all sizes, shared passages, exact copies in other case."""
    rng = random.Random(seed)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(rng.randint(2, 7)))
    passage, rows = [word() for _ in range(60)], []
    for n in (1, 2, 4, 5, 6, 7, 8, 9, 11, 12, 13, 20, 40, 63, 64, 70, 85, 130, 300, 520, 900, 1100):
        base = [word() for _ in range(n)]
        for step in range(6):
            text = list(base)
            for _ in range(rng.randint(0, max(1, n // (20 + 6 * step)))):
                text[rng.randrange(n)] = word()
            if step % 3 == 2:
                text += [word() for _ in range(rng.randint(0, n // 3))]
            if step == 5:
                base = text
            rows.append(" ".join(text))
    rows += [rows[-1].upper(), rows[3] + "\n"] + [" ".join([word() for _ in range(30)] + passage) for _ in range(40)]
    rng.shuffle(rows)
    return list(enumerate(rows, 1))


def test_same_components_as_brute_force(spark):
    for seed, share in ((1, 0.001), (2, 0.1)):
        rows = corpus(seed)
        got = jj.near_duplicates(helpers.docs(spark, rows), share=share).collect()
        assert sorted((tuple(r) for r in got), key=str) == brute(rows)


def test_given_table_and_awkward_rows(spark, sf):
    for df in (spark.read.parquet(f"{sf}/documents.parquet"), helpers.clashing(helpers.awkward(spark)), helpers.awkward(spark).limit(0)):
        rows = [(r.doc_id, r.text) for r in df.select("doc_id", "text").collect()]
        assert sorted((tuple(r) for r in jj.near_duplicates(df).collect()), key=str) == brute(rows)


def test_one_large_group_of_near_copies_is_not_compared_in_pairs(spark):
    rng = random.Random(5)
    base = [f"w{k}" for k in range(200)]
    rows = []
    for i in range(400):
        text = list(base)
        text[rng.randrange(200)] = f"x{i}"
        rows.append((i, " ".join(text)))
    got = jj.near_duplicates(helpers.docs(spark, rows)).collect()
    assert {r.component_id for r in got} == {0}


@settings(max_examples=60, deadline=None)
@given(st.integers(1, 700), st.integers(0, 10**6))
def test_similar_sets_share_an_emitted_part(n, seed):
    rng = np.random.default_rng(seed)
    pool = np.unique(rng.integers(0, 2**63, 2 * n + 4).astype(np.uint64))
    a = pool[:n]
    drop = int(rng.integers(0, n // 4 + 1))
    add = int(rng.integers(0, n // 4 + 1))
    b = np.unique(np.concatenate((a[drop:], pool[n : n + add])))
    both = len(np.intersect1d(a, b))
    if not len(b) or 100 * both < 75 * (len(a) + len(b) - both) or len(a) == len(b) == both:
        return
    hot = np.sort(rng.choice(pool, len(pool) // 2, replace=False))
    prints = [set() for _ in "ab"]
    for s, out in zip((a, b), prints, strict=True):
        for band in jj.bands(len(s)):
            out.update(jj.emitted(s, band, hot, 75)[0].tolist())
            p, _ = jj.parts(s, band, hot)
            assert len(p) <= len(s)
    assert prints[0] & prints[1]


def test_parts_that_differ_bound_the_difference():
    rng = np.random.default_rng(9)
    a = np.unique(rng.integers(0, 2**63, 300).astype(np.uint64))
    b = np.unique(np.concatenate((a[20:], rng.integers(0, 2**63, 15).astype(np.uint64))))
    pa, pb = (set(jj.parts(s, 1, np.zeros(0, np.uint64))[0].tolist()) for s in (a, b))
    assert max(len(pa - pb), len(pb - pa)) <= len(np.setxor1d(a, b))


def test_shingle_hashes_follow_words():
    for text in ("", "a", "A b\tC d e F", "x\x0by z", "é É 漢 字 \x1c q", "w " * 20000):
        assert len(shingles.shingle_set(text)) == len(sets_of(text))
    assert (shingles.shingle_set("A b c d e") == shingles.shingle_set("a  B C\nd e")).all()
    assert (shingles.shingle_set("a b") != shingles.shingle_set("a c")).all()


def test_components_of_a_long_path(spark):
    links = spark.createDataFrame([(k, k + 1) for k in range(100)] + [(500, 500), (900, 901)], "a long, b long")
    got = {r.node: r.component for r in connected_components(links).collect()}
    assert got == {**{k: 0 for k in range(101)}, 900: 900, 901: 900}


def test_components_of_long_chains_with_ids_in_any_order(spark):
    ids = list(range(1001))
    random.Random(6).shuffle(ids)
    hill = [*range(2000, 2300, 2), *range(2299, 2000, -2)]
    links = spark.createDataFrame([*zip(ids, ids[1:], strict=False), *zip(hill, hill[1:], strict=False)], "a long, b long")
    got = {r.node: r.component for r in connected_components(links).collect()}
    assert got == {**dict.fromkeys(ids, 0), **dict.fromkeys(hill, 2000)}
