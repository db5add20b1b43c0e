import random
import re
from collections import defaultdict

from conceptbridge.llm import mixing, url_filter

from . import helpers


def test_mix_budgets(spark, sf):
    for df in (spark.read.parquet(f"{sf}/documents.parquet"), helpers.clashing(helpers.awkward(spark)), helpers.awkward(spark).limit(0)):
        rows = mixing.mix(df).collect()
        assert len(rows) == df.count()
        by = defaultdict(list)
        for r in rows:
            assert 0 <= r.taken <= 3 * r["size"]
            by[(r.source_size, r.target)].append(r)
        for (size, target), group in by.items():
            assert target <= 3 * size + 1e-9 and sum(g.taken for g in group) % max(1, int(target)) == 0
        if rows:
            assert abs(sum(t for _, t in by) - sum(r["size"] for r in rows)) < 1e-6 * max(1, sum(r["size"] for r in rows)) or len(by) < 3


def fill(sizes):
    """Water-filling by repeated sharing."""
    order = sorted(sizes, key=lambda s: (s is None, s or ""))
    weight, target, left = {s: k % 3 + 1 for k, s in enumerate(order)}, dict.fromkeys(order, 0.0), float(sum(sizes.values()))
    free = set(order)
    while left > 1e-9 and free:
        w = sum(weight[s] for s in free)
        over = {s for s in free if target[s] + left * weight[s] / w >= 3 * sizes[s]}
        if not over:
            for s in free:
                target[s] += left * weight[s] / w
            break
        for s in over:
            left -= 3 * sizes[s] - target[s]
            target[s] = 3.0 * sizes[s]
        free -= over
    return target


def test_targets_are_the_shared_levels(spark):
    rng = random.Random(4)
    for n in (1, 2, 5, 30):
        sizes = {(None if k == 0 else f"s{k}"): rng.choice((0, 3, 50, 1000, 100000)) for k in range(n)}
        df = spark.createDataFrame(list(sizes.items()), "source string, source_size long")
        got = {r.source: r.target for r in mixing.targets(df).collect()}
        want = fill(sizes)
        assert all(abs(got[s] - want[s]) < 1e-6 * max(1, want[s]) for s in sizes)


def test_mix_does_not_depend_on_partitions_and_cuts(spark):
    rows = [(k, "w " * (k % 7), "en", "abc"[k % 3]) for k in range(60)]
    df = helpers.docs(spark, rows)
    one = sorted(map(tuple, mixing.mix(df).collect()))
    assert one == sorted(map(tuple, mixing.mix(df.repartition(7)).collect()))
    taken = {r[0]: r[4] for r in one}
    out = mixing.mixed_documents(df)
    assert out.columns == df.columns
    words = defaultdict(int)
    for r in out.collect():
        words[r.doc_id] += len(r.text.split())
        assert r.n_chars == len(r.text)
    assert {k: v for k, v in taken.items() if v} == dict(words)


def test_repeated_rows_and_nulls_meet_the_budget(spark):
    rows = [(7, "a b c", "en", "s")] * 50 + [(None, f"x y {k}", "en", "s") for k in range(40)] + [(None, "x y z", "en", "s")] * 5 + [(k, "q " * 30, "en", "t") for k in range(100, 120)]
    df = helpers.docs(spark, rows)
    got = mixing.mix(df).collect()
    by = defaultdict(list)
    for r in got:
        assert 0 <= r.taken <= 3 * r["size"]
        by[r.target].append(r.taken)
    assert len(got) == len(rows) and all(int(target) - 50 <= sum(taken) <= target for target, taken in by.items())
    words = sum(len(r.text.split()) for r in mixing.mixed_documents(df).collect())
    assert words == sum(r.taken for r in got)


URLS = [
    "http://example.com/en/1", "https://WWW.Example.com/en/x?y", "http://a.b.example.com/en/", "http://notexample.com/en/", "http://x.net/es/..", "http://net/fr/", "http://x.net/ES/", "http://org/x.example.com/en/", "x://example.com", "x://example.com?/en/", "http://com/", "http://com#/", "no scheme", "", None, "a://b://c.com/d", "http://example.com.net/es/", "http://é.com/", "http://.com/", "http://u@example.com:80/en/", "://x.net/fr/", "http://x.com/\n/é", "h://" + "a" * 5000 + ".net/es/" + "b" * 5000,
]


def judged(url):
    host = path = ""
    if url and "://" in url:
        rest = url.split("://", 1)[1]
        cut = min([rest.find(c) for c in "/?#" if c in rest] or [len(rest)])
        host, rest = rest[:cut], rest[cut:]
        host = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in host)
        path = rest[: min([rest.find(c) for c in "?#" if c in rest] or [len(rest)])]
    fits = [(len(h + p), h + p, v) for v, h, p in url_filter.RULES if (host == h or host.endswith("." + h)) and path.startswith(p)]
    best = max(fits, default=(0, None, "allow"))
    return host, path, best[1], best[2]


def test_urls(spark):
    df = spark.createDataFrame([(k, u, k) for k, u in enumerate(URLS)], "page_id long, url string, rule int")
    got = {r.page_id: (r.host, r.path, r.rule, r.verdict) for r in url_filter.judge(df).collect()}
    assert got == {k: judged(u) for k, u in enumerate(URLS)}
    assert url_filter.judge(df.limit(0)).count() == 0


def test_rules_over_several_words(spark):
    rng = random.Random(6)
    rules = tuple((rng.choice(("allow", "block")), ".".join(rng.choice("ab") * rng.randint(1, 3) for _ in range(rng.randint(1, 3))), "/" + "".join(rng.choice("ab/") for _ in range(rng.randint(0, 40)))) for _ in range(40))
    automaton = url_filter.compile_rules(rules)
    assert automaton.words > 3
    urls = [(rng.choice(rules)[1], rng.choice(rules)[2] + "a") for _ in range(500)] + [(f"x.{h}", p) for _, h, p in rules]
    fits = url_filter.scan(automaton, [f".{h}{p}".encode() for h, p in urls])
    for (h, p), row in zip(urls, fits, strict=True):
        assert list(row) == [(h == rh or h.endswith("." + rh)) and p.startswith(rp) for _, rh, rp in rules]


def test_wildcards_in_rules(spark):
    as_regex = lambda g, any_: "".join(any_ + "*" if c == "*" else any_ if c == "?" else re.escape(c) for c in g)
    rng = random.Random(7)
    some = lambda letters, n: "".join(rng.choice(letters) for _ in range(rng.randint(1, n)))
    rules = [("block", "example.com", "/*/ads/"), ("block", "*", "/a?*b"), *(("block", some("ab.*?", 5), "/" + some("abé/*?", 6)) for _ in range(60))]
    urls = [("example.com", "/x/y/ads/1"), ("x.example.com", "/ads/"), *((some("ab.", 6), "/" + some("abé/", 8)) for _ in range(800))]
    fits = url_filter.scan(url_filter.compile_rules(tuple(rules)), [f".{h}{p}".encode() for h, p in urls])
    assert fits[0, 0] and not fits[1, 0]
    for (h, p), row in zip(urls, fits, strict=True):
        assert list(row) == [bool(re.match(f"[^/]*\\.{as_regex(rh, '[^/]')}{as_regex(rp, '.')}", f".{h}{p}", re.S)) for _, rh, rp in rules], (h, p)
