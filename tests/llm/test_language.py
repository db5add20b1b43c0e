import math
import re
from collections import Counter

import numpy as np
from pyspark.sql import functions as F

from conceptbridge.llm import language as lg

from . import helpers


def test_held_out_accuracy(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    rows = lg.identify(docs).join(docs.select("doc_id", "lang"), "doc_id").collect()
    assert len(rows) == docs.count()
    held = [r for r in rows if r.held_out]
    assert len(held) > 200 and np.mean([r.lang_pred == r.lang for r in held]) > 0.98
    assert all(0 <= r.score <= 1 for r in rows)


def test_mixtures_are_seen():
    docs = {"a": "kala mano " * 50, "b": "xyz wvu " * 50}
    table = np.stack([lg.trigram_counts(t) for t in docs.values()], axis=1) + lg.SMOOTHING
    p = table / table.sum(axis=0)
    for share in (0.0, 0.3, 0.5):
        n = lg.trigram_counts("kala mano " * int(100 * (1 - share)) + "xyz wvu " * int(100 * share)).astype(float)
        at = np.flatnonzero(n)
        best, found = lg.language_set(n[at], p[at])
        assert len(best) == (1 if share == 0 else 2)
        if share:
            assert abs(dict(zip(best, found, strict=True))[1] - n[lg.trigram_counts(docs["b"]) > 0].sum() / n.sum()) < 0.02


def test_proportions_raise_the_likelihood():
    rng = np.random.default_rng(0)
    p = rng.dirichlet(np.ones(200), 3).T
    n = rng.multinomial(5000, p @ [0.6, 0.3, 0.1]).astype(float)
    values = [lg.proportions(n, p, k)[1] for k in range(1, 20)]
    assert all(b >= a - 1e-9 for a, b in zip(values, values[1:], strict=False))
    assert np.abs(lg.proportions(n, p, 200)[0] - [0.6, 0.3, 0.1]).max() < 0.05


def test_awkward_rows(spark):
    df = helpers.clashing(helpers.awkward(spark))
    got = lg.identify(df).collect()
    assert len(got) == df.count() and got[0].asDict().keys() == {"doc_id", "held_out", "lang_pred", "score"}
    by = {r.doc_id: r for r in got}
    assert all(by[k].lang_pred == "und" and by[k].score == 0 for k in (1, 2, 3))
    assert by[7].lang_pred in ("en", "de", "fr") and by[None].held_out is False
    assert lg.identify(df.limit(0)).count() == 0
    nothing = helpers.docs(spark, [(1, "abc")]).withColumn("lang", F.lit(None).cast("string"))
    assert [r.lang_pred for r in lg.identify(nothing).collect()] == ["und"]


def brute_model(rows):
    """Trigram probabilities by language, with dictionaries of strings."""
    counts = {}
    for text, lang in rows:
        if lang is not None:
            counts.setdefault(lang, Counter()).update(grams(text))
    return counts


def grams(text):
    plain = "".join(c if c.isalpha() else " " for c in (text or "").lower())
    padded = " " + re.sub(" +", " ", plain).strip(" ") + " "
    padded = " " + padded if plain[:1] == " " else padded
    return [padded[k : k + 3] for k in range(len(padded) - 2) if padded[k + 1] != " "]


def test_same_languages_as_a_plain_mixture(spark, sf):
    rows = [(r.doc_id, r.text, r.lang) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()][:120]
    rows += [(9000, "", "en"), (9001, None, "de"), (9002, "12 34", "fr")]
    df = helpers.docs(spark, rows)
    fitted = {r.doc_id for r in df.where(~lg.held_out(F.col("doc_id"))).collect()}
    counts = brute_model([(t, g) for i, t, g in rows if i in fitted and any(c.isalpha() for c in t or "")])
    langs, got = sorted(counts), {r.doc_id: r for r in lg.predict(df, lg.fit(df)).collect()}
    total = {g: sum(counts[g].values()) + lg.SMOOTHING * lg.FEATURES for g in langs}
    assert len(got) == len(rows)
    for i, text, _ in rows:
        seen = Counter(grams(text))
        if not any(c.isalpha() for c in text or ""):
            assert got[i].lang_pred == "und" and got[i].score == 0
            continue
        p = {w: [(counts[g][w] + lg.SMOOTHING) / total[g] for g in langs] for w in seen}
        n = sum(seen.values())

        def mixture(at):
            share = [1 / len(at)] * len(at)
            for _ in range(200):
                new = [0.0] * len(at)
                for w, c in seen.items():
                    both = sum(s * p[w][a] for s, a in zip(share, at, strict=True))
                    for k, a in enumerate(at):
                        new[k] += c * share[k] * p[w][a] / both / n
                share = new
            return share, sum(c * math.log(sum(s * p[w][a] for s, a in zip(share, at, strict=True))) for w, c in seen.items())

        step = lg.PENALTY * math.log(n + 1)
        best = max((([a], [1.0], mixture([a])[1]) for a in range(len(langs))), key=lambda x: x[2])
        every = mixture(range(len(langs)))[0]
        order = sorted(range(len(langs)), key=lambda a: -every[a])
        for k in range(2, len(langs) + 1):
            share, value = mixture(order[:k])
            if value - (k - 1) * step > best[2] - (len(best[0]) - 1) * step:
                best = (order[:k], share, value)
        top = max(zip(best[1], best[0], strict=True))
        assert got[i].lang_pred == langs[top[1]] and abs(got[i].score - top[0]) < 0.02, i
