import hashlib
import re

import numpy as np

from conceptbridge.llm import common
from conceptbridge.llm import exact_dedup as ed

from . import helpers


def brute(rows):
    norm = lambda t: re.sub(r"[\x20\x09-\x0D]+", " ", t or "")
    groups = {}
    for i, t in rows:
        groups.setdefault(norm(t), []).append(i)
    out = []
    for i, t in rows:
        ids = groups[norm(t)]
        keep = min((x for x in ids if x is not None), default=None)
        out.append((i, keep, len(ids), keep is None or i == keep, hashlib.sha256(norm(t).encode()).hexdigest()))
    return sorted(out, key=str)


def test_function_is_minimal_and_perfect():
    rng = np.random.default_rng(1)
    for n in (1, 2, 7, 1000):
        raw = rng.integers(0, 256, (n, 32), dtype=np.uint8)
        pilots, slots = ed.build_function(raw)
        assert sorted(slots) == list(range(n))
        table = np.empty_like(raw)
        table[slots] = raw
        assert (ed.lookup(raw, pilots, table) == slots).all()
        other = raw.copy()
        other[:, 31] ^= 1  # same slot, other bytes
        assert (ed.lookup(other, pilots, table) == -1).all()


def test_given_table_and_awkward_rows(spark, sf):
    given = spark.read.parquet(f"{sf}/documents.parquet")
    for df in (given, helpers.awkward(spark), helpers.clashing(helpers.awkward(spark)), helpers.awkward(spark).limit(0)):
        rows = [(r.doc_id, r.text) for r in df.select("doc_id", "text").collect()]
        got = sorted((tuple(r) for r in ed.exact_dedup(df).collect()), key=str)
        assert [g[:5] for g in got] == brute(rows)


def test_large_groups_are_broadcast_and_others_shuffled(spark, monkeypatch):
    rows = [(k, "copy") for k in range(30)] + [(k, f"text {k % 7}") for k in range(30, 50)] + [(None, "copy"), (50, "alone")]
    df = helpers.docs(spark, rows)
    for most in (1, 3, 1 << 16):  # none, one and all groups are large
        monkeypatch.setattr(common, "HOT_GROUPS", most)
        assert [tuple(r)[:5] for r in sorted(ed.exact_dedup(df).collect(), key=lambda r: str(tuple(r)))] == brute(rows)


def test_index_serves_a_later_batch(spark, tmp_path):
    old = ed.digested(helpers.docs(spark, [(5, "a b"), (9, "a  b"), (7, "c")]))
    ed.build_index(old, 4).write.parquet(str(tmp_path / "index"))
    new = ed.digested(helpers.docs(spark, [(11, "a\nb"), (12, "d"), (13, "d")]))
    got = {(r.known, r.winner, r["size"]) for r in ed.probe(new, spark.read.parquet(str(tmp_path / "index")), 4).collect()}
    assert got == {(True, 5, 3), (False, 12, 2)}
