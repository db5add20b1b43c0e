"""URL rules by a bit-parallel wildcard automaton.

Every rule is a glob over the canonical URL "." + host + path; its positions are packed
one after the other into an array of 64-bit words.  A step reads one byte of all URLs of
a batch at once: bits move up by one (with a carry between words) where the byte fits,
and stay where a wildcard stands.  All rules advance together.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import ship

#: Fixed values of the contract: (verdict, host, path).
RULES = (
    ("allow", "com", "/"),
    ("block", "example.com", "/en/"),
    ("allow", "www.example.com", "/en/"),
    ("block", "net", "/es/"),
    ("block", "net", "/fr/"),
)
DEFAULT = "allow"
BATCH = 8192


@dataclass(frozen=True)
class Automaton:
    """move[byte]: bits that may be entered by the byte; stay[byte]: wildcards that hold on it."""

    move: np.ndarray
    stay: np.ndarray
    start: np.ndarray
    accept: np.ndarray
    finals: tuple[tuple[int, int], ...]
    words: int


def _steps(glob: str, in_host: bool) -> list[tuple[list[int], list[int]]]:
    """For each position of a glob: the bytes that enter it, and those that hold it."""
    every = [b for b in range(256) if not (in_host and b == ord("/"))]
    steps: list[tuple[list[int], list[int]]] = []
    for c in glob:
        if c == "*":
            steps[-1] = (steps[-1][0], every)
        elif c == "?":
            steps.append(([b for b in every if not 128 <= b < 192], list(range(128, 192))))
        else:
            steps += [([b], []) for b in c.encode()]
    return steps


def compile_rules(rules: tuple) -> Automaton:
    """Rules as globs: a wildcard over host bytes, then ".host" and the path's beginning.

    Bit 0 of a rule is its wildcard, which holds on any byte but "/", so subdomains match
    and a path can't pass for a host; one more bit stands for each byte after it.  "*" in a rule
    fits any characters and "?" one, in the host none that is "/": the bit before "*" holds on
    any byte, that of "?" is entered by a character's first byte and holds on its others.
    """
    if wild := [path for _, _, path in rules if path[:1] in ("*", "?")]:
        raise ValueError(f"paths start with a slash, not with a wildcard: {wild}")
    globs = [_steps(f".{host}", True) + _steps(path, False) for _, host, path in rules]
    words = max(1, -(-sum(len(g) + 1 for g in globs) // 64))
    move, stay = np.zeros((256, words), np.uint64), np.zeros((256, words), np.uint64)
    start, accept, finals, at = np.zeros(words, np.uint64), np.zeros(words, np.uint64), [], 0
    one = lambda i: (i // 64, np.uint64(1 << (i % 64)))
    for g in globs:
        w, bit = one(at)
        start[w] |= bit
        stay[:, w] |= bit
        stay[ord("/"), w] &= ~bit
        for k, (enter, hold) in enumerate(g, 1):
            w, bit = one(at + k)
            move[enter, w] |= bit
            stay[hold, w] |= bit
        accept[w] |= bit
        finals.append(((at + len(g)) // 64, (at + len(g)) % 64))
        at += len(g) + 1
    return Automaton(move, stay, start, accept, tuple(finals), words)


def scan(automaton: Automaton, urls: list[bytes]) -> np.ndarray:
    """Which rules fit which canonical URLs, as a boolean matrix; URLs that can match no more drop out."""
    a, n = automaton, len(urls)
    hits = np.zeros((n, a.words), np.uint64)
    lengths = np.fromiter(map(len, urls), np.int64, n)
    flat = np.frombuffer(b"".join(urls) + b"\0", np.uint8)
    first = np.concatenate(([0], np.cumsum(lengths)[:-1])) if n else np.zeros(0, np.int64)
    alive, state, i = np.flatnonzero(lengths > 0), None, 0
    state = np.broadcast_to(a.start, (len(alive), a.words)).copy()
    while len(alive):
        byte = flat[first[alive] + i]
        moved = state << np.uint64(1)
        if a.words > 1:
            moved[:, 1:] |= state[:, :-1] >> np.uint64(63)
        state = (moved & a.move[byte]) | (state & a.stay[byte])
        hits[alive] |= state & a.accept
        i += 1
        on = (lengths[alive] > i) & state.any(axis=1)
        alive, state = alive[on], state[on]
    return np.stack([(hits[:, w] >> np.uint64(b)) & np.uint64(1) for w, b in a.finals], axis=1).astype(bool) if n else np.zeros((0, len(a.finals)), bool)


def host_of(url: Column) -> Column:
    """After the first :// up to / ? # or the end, A-Z lower-cased; empty without ://."""
    host = F.regexp_extract(F.coalesce(url, F.lit("")), r"(?s)^.*?://([^/?#]*)", 1)
    return F.translate(host, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def path_of(url: Column) -> Column:
    return F.regexp_extract(F.coalesce(url, F.lit("")), r"(?s)^.*?://[^/?#]*([^?#]*)", 1)


def judge(pages: DataFrame, rules: tuple = RULES, default: str = DEFAULT) -> DataFrame:
    """page_id, host, path, rule, verdict for every row of pages.

    A rule fits its host and all subdomains if the path starts with the rule's; the longest
    fitting rule decides, and where none fits rule is null and the verdict the default.
    Null or malformed urls have an empty host and path and fit nothing.  Rows, repeated ones
    too, stay as they are; other columns are ignored.
    """
    ship(pages.sparkSession)
    names = [f"{host}{path}" for _, host, path in rules]
    order = sorted(range(len(rules)), key=lambda k: (-len(names[k]), names[k]))
    verdicts = [rules[k][0] for k in order]
    labels = [names[k] for k in order]
    automaton = compile_rules(tuple(rules[k] for k in order))

    def judged(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for whole in batches:
            for k in range(0, len(whole), BATCH):
                pdf = whole.iloc[k : k + BATCH].reset_index(drop=True)
                fits = scan(automaton, [f".{h}{p}".encode() if h or p else b"" for h, p in zip(pdf.host, pdf.path, strict=True)])
                any_fit, best = fits.any(axis=1), fits.argmax(axis=1)
                pdf["rule"] = [labels[b] if f else None for f, b in zip(any_fit, best, strict=True)]
                pdf["verdict"] = [verdicts[b] if f else default for f, b in zip(any_fit, best, strict=True)]
                yield pdf

    rows = pages.select("page_id", host_of(F.col("url")).alias("host"), path_of(F.col("url")).alias("path"))
    kind = dict(rows.dtypes)["page_id"]
    return rows.mapInPandas(judged, f"page_id {kind}, host string, path string, rule string, verdict string")
