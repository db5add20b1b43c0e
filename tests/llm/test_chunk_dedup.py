import random

import numpy as np

from conceptbridge.llm import chunk_dedup as cd

from . import helpers


def words(rng, n):
    return " ".join("".join(rng.choice("abcdefghijklmno") for _ in range(rng.randint(2, 9))) for _ in range(n))


def test_boundaries_resist_shifts():
    rng = random.Random(1)
    body = words(rng, 3000).encode()
    ends = cd.boundaries(np.frombuffer(body, np.uint8))
    sizes = np.diff(np.concatenate(([0], ends)))
    assert ends[-1] == len(body) and sizes.max() <= cd.MOST and (sizes[1:-1] >= cd.LEAST).all()
    moved = b"inserted here " + body[:4000] + b"XY" + body[4000:]
    pieces = lambda b: [b[s:e] for s, e in zip([0, *cd.boundaries(np.frombuffer(b, np.uint8))[:-1]], cd.boundaries(np.frombuffer(b, np.uint8)), strict=True)]
    assert len(set(pieces(body)) - set(pieces(moved))) <= 4
    assert [len(x) for x in pieces(b"a" * 2000)][:3] == [cd.MOST] * 3 or len(pieces(b"a" * 2000)) >= 3
    assert not len(cd.boundaries(np.zeros(0, np.uint8)))


def test_planted_passages_are_caught_and_others_left(spark):
    rng = random.Random(2)
    passages = [words(rng, rng.randint(51, 90)) for _ in range(40)]
    rows, planted = [], {}
    for i in range(400):
        parts = [words(rng, rng.randint(20, 200)), words(rng, rng.randint(20, 200))]
        if i < 120:
            planted[i] = i % 40
            parts.insert(1, passages[i % 40])
        rows.append((i, " ".join(parts)))
    df = helpers.docs(spark, rows)
    spans = cd.repeated_spans(df).collect()
    later = {i for i in planted if i >= 40}
    assert {s.doc_id for s in spans} == later
    text = dict(rows)
    for s in spans:
        body = text[s.doc_id].encode()
        cut = body[s.start : s.start + s.n_bytes]
        assert cut in text[s.keep_id].encode() and cut.strip() in passages[planted[s.doc_id]].encode()
    cleaned = {r.doc_id: r.text for r in cd.without_repeats(df).collect()}
    for i, t in rows:
        assert cleaned[i] == t if i not in later else len(cleaned[i]) < len(t)


def test_copies_and_awkward_rows(spark):
    rng = random.Random(3)
    long = words(rng, 500)
    df = helpers.clashing(helpers.docs(spark, [(5, long), (3, long), (9, long + " " + words(rng, 50)), (1, None), (2, ""), (None, long)]))
    got = sorted((s.doc_id, s.start, s.keep_id) for s in cd.repeated_spans(df).collect())
    assert got == [(5, 0, 3), (9, 0, 3)]
    out = cd.without_repeats(df)
    assert out.columns == df.columns and {r.doc_id: r.text for r in out.collect()}[5] == ""
    assert cd.repeated_spans(helpers.awkward(spark)).count() == 0 and cd.repeated_spans(df.limit(0)).count() == 0


def test_repeats_inside_a_document_count_once_another_has_them(spark):
    rng = random.Random(4)
    passage = words(rng, 80)
    rows = [(1, words(rng, 30) + " " + passage), (2, passage + " " + words(rng, 30) + " " + passage), (3, "x y " * 2000)]
    spans = cd.repeated_spans(helpers.docs(spark, rows)).collect()
    assert sorted(s.doc_id for s in spans) == [2, 2]


def test_no_passage_of_just_over_fifty_words_is_lost(spark):
    rng = random.Random(5)
    short = lambda n: " ".join("".join(rng.choice("abcdefghijklmno") for _ in range(rng.randint(2, 6))) for _ in range(n))
    rows = []
    for k in range(300):
        passage = short(51)
        rows += [(2 * k, f"{short(40)} {passage} {short(40)}"), (2 * k + 1, f"{short(70)} {passage} {short(20)}")]
    df = helpers.docs(spark, rows)
    assert {(s.doc_id, s.keep_id) for s in cd.repeated_spans(df).collect()} == {(2 * k + 1, 2 * k) for k in range(300)}
    assert cd.repeated_spans(df, least_words=1 << 20).count() < 300


def brute_spans(rows, least_span, least_words):
    """Spans by a plain pass over all chunks: a dictionary of chunk texts, then runs in each document."""
    first, per = {}, {}
    for i, text in sorted((r for r in rows if r[0] is not None and r[1]), key=lambda r: r[0]):
        plain, places = cd.unspaced(text.encode())
        ends = [int(e) for e in cd.boundaries(plain)]
        starts = [0, *ends[:-1]]
        per[i] = [(plain.tobytes()[s:e], int(places[s]), int(places[e]), s, e) for s, e in zip(starts, ends, strict=True)], plain.tobytes()
        for body, *_ in per[i][0]:
            first.setdefault(body, i)
    out = []
    for i, (found, plain) in per.items():
        runs, last = [], None
        for k, (body, *_) in enumerate(found):
            if first[body] != i:
                if last != k - 1:
                    runs.append([])
                runs[-1].append(k)
                last = k
        for run in runs:
            a, b = run[0], run[-1]
            start, end = found[a][1], found[b][2]
            lo = max((found[a - 1][3] if a else 0) - cd._REACH, 0)
            hi = found[b + 1][4] if b + 1 < len(found) else found[b][4]
            if end - start >= least_span or plain[lo:hi].count(b" ") + 1 >= least_words:
                out.append((i, start, end - start, len(run), min(first[found[k][0]] for k in run)))
    return sorted(out)


def test_same_spans_as_brute_force(spark, sf):
    rng = random.Random(9)
    given = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    shared = [words(rng, rng.randint(5, 120)) for _ in range(12)]
    made = [(k, " ".join(rng.choice([words(rng, rng.randint(1, 60)), rng.choice(shared), "\t\n é " * 5]) for _ in range(rng.randint(0, 6)))) for k in range(150)]
    for rows in (given, made):
        got = sorted((s.doc_id, s.start, s.n_bytes, s.n_chunks, s.keep_id) for s in cd.repeated_spans(helpers.docs(spark, rows)).collect())
        assert got == brute_spans(rows, cd.LEAST_SPAN, cd.LEAST_WORDS) and got
