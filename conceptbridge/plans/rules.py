"""Logic rules over DataFrames: safe Datalog with function terms, comparisons, counts and negation.

A program maps predicate names to rules; extensional predicates are DataFrames whose columns
are taken by position.  Bodies compile to joins, negation to anti-joins; fixpoints are naive,
semi-naive or, for programs that aren't stratified, well-founded.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.terms import skolem
from ..storage import checked_broadcast, written


@dataclass(frozen=True)
class Var:
    name: str


@dataclass(frozen=True)
class Term:
    """A function term over variables and constants."""

    name: str
    args: tuple


@dataclass(frozen=True)
class Atom:
    pred: str
    args: tuple


@dataclass(frozen=True)
class Not:
    atom: Atom


@dataclass(frozen=True)
class Cmp:
    left: object
    op: str
    right: object


@dataclass(frozen=True)
class Count:
    """result = number of distinct values of var in atom, grouped by the variables in by."""

    result: Var
    var: Var
    by: tuple
    atom: Atom


@dataclass(frozen=True)
class Rule:
    head: Atom
    body: tuple = field(default_factory=tuple)


class UnsafeRule(ValueError):
    pass


class NotStratified(ValueError):
    pass


def v(names: str) -> tuple[Var, ...]:
    return tuple(map(Var, names.split()))


def _vars(x) -> set[str]:
    if isinstance(x, Var):
        return {x.name}
    if isinstance(x, Term):
        return set().union(*map(_vars, x.args)) if x.args else set()
    if isinstance(x, Atom):
        return set().union(*map(_vars, x.args)) if x.args else set()
    return set()


def check_safe(rule: Rule) -> None:
    """Every variable of the head, of negation and of comparisons is bound by a positive literal."""
    bound = set()
    for lit in rule.body:
        if isinstance(lit, Atom):
            bound |= _vars(lit)
        if isinstance(lit, Count):
            bound |= {lit.result.name, *(b.name for b in lit.by)}
    for lit in rule.body:
        used = _vars(lit.atom) if isinstance(lit, Not) else _vars(lit.left) | _vars(lit.right) if isinstance(lit, Cmp) else set()
        if isinstance(lit, Not):
            used = {u for u in used if not u.startswith("_")}
        if not used <= bound:
            raise UnsafeRule(f"{sorted(used - bound)} in {rule}")
    if not _vars(rule.head) <= bound:
        raise UnsafeRule(f"{sorted(_vars(rule.head) - bound)} in the head of {rule}")


def _column(x):
    if isinstance(x, Var):
        return F.col(f"v_{x.name}")
    if isinstance(x, Term):
        return skolem(x.name, *map(_column, x.args))
    return F.lit(x)


def _bind(atom: Atom, env: dict[str, DataFrame]) -> DataFrame:
    """The atom's relation with a column v_<name> per variable, constants and repeated variables applied."""
    df = env[atom.pred]
    if len(df.columns) != len(atom.args):
        raise ValueError(f"{atom.pred} has {len(df.columns)} places")
    df = df.toDF(*[f"c_{k}" for k in range(len(atom.args))])
    first: dict[str, str] = {}
    for k, a in enumerate(atom.args):
        if isinstance(a, Var):
            if a.name in first:
                df = df.where(F.col(f"c_{k}") == F.col(first[a.name]))
            else:
                first[a.name] = f"c_{k}"
        else:
            df = df.where(F.col(f"c_{k}") == F.lit(a))
    return df.select(*[F.col(c).alias(f"v_{n}") for n, c in first.items() if not n.startswith("_")]) if any(not n.startswith("_") for n in first) else df.select(F.lit(1).alias("v__")).distinct()


_OPS = {"=": lambda a, b: a == b, "!=": lambda a, b: a != b, "<": lambda a, b: a < b, "<=": lambda a, b: a <= b, ">": lambda a, b: a > b, ">=": lambda a, b: a >= b}


def compile_rule(rule: Rule, env: dict[str, DataFrame], negative: dict[str, DataFrame] | None = None, delta: tuple[int, DataFrame] | None = None) -> DataFrame:
    """The rule's head rows.  negative: what negated atoms look at (env by default); delta: a body place that reads a change instead."""
    check_safe(rule)
    out = None
    for k, lit in enumerate(rule.body):
        if isinstance(lit, Atom):
            part = _bind(lit, {**env, lit.pred: delta[1]} if delta and delta[0] == k else env)
        elif isinstance(lit, Count):
            part = _bind(lit.atom, env).groupBy(*[f"v_{b.name}" for b in lit.by]).agg(F.count_distinct(f"v_{lit.var.name}").alias(f"v_{lit.result.name}"))
        else:
            continue
        if out is None:
            out = part
        else:
            on = [c for c in part.columns if c in out.columns]
            out = out.join(part, on) if on else out.crossJoin(F.broadcast(part.limit(1)) if part.columns == ["v__"] else checked_broadcast(part))
    for lit in rule.body:
        if isinstance(lit, Cmp):
            out = out.where(_OPS[lit.op](_column(lit.left), _column(lit.right)))
    for lit in rule.body:
        if isinstance(lit, Not):
            part = _bind(lit.atom, negative if negative is not None else env)
            on = [c for c in part.columns if c in out.columns]
            out = out.join(part.select(*on).distinct(), on, "left_anti")
    return out.select(*[_column(a).alias(f"c_{k}") for k, a in enumerate(rule.head.args)]).distinct()


def _depends(rules: list[Rule]) -> dict[str, set[tuple[str, bool]]]:
    """head predicate -> (predicate in a body, is it negated or counted)."""
    out: dict[str, set[tuple[str, bool]]] = {}
    for r in rules:
        d = out.setdefault(r.head.pred, set())
        for lit in r.body:
            if isinstance(lit, Atom):
                d.add((lit.pred, False))
            elif isinstance(lit, Not):
                d.add((lit.atom.pred, True))
            elif isinstance(lit, Count):
                d.add((lit.atom.pred, True))
    return out


def _reach(dep: dict[str, set[tuple[str, bool]]], start: str) -> set[str]:
    seen, front = set(), [start]
    while front:
        for p, _ in dep.get(front.pop(), ()):
            if p not in seen:
                seen.add(p)
                front.append(p)
    return seen


def is_recursive(rules: list[Rule]) -> bool:
    dep = _depends(rules)
    return any(h in _reach(dep, h) for h in dep)


def reified(relations: dict[str, DataFrame]) -> DataFrame:
    """holds(r, x, y): binary relations as rows, so that rules may have variables for relations.

    Bulk relations are read where a rule needs them; a constant in the place of r prunes the others.
    """
    parts = [df.toDF("x", "y").select(F.lit(name).alias("r"), F.col("x").cast("string").alias("x"), F.col("y").cast("string").alias("y")) for name, df in relations.items()]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def unreified(holds: DataFrame, relation: str) -> DataFrame:
    return holds.where(F.col(holds.columns[0]) == relation).select(*holds.columns[1:]).toDF("x", "y")


def has_function_terms(rules: list[Rule]) -> bool:
    return any(isinstance(a, Term) for r in rules for a in r.head.args)


def stratify(rules: list[Rule]) -> list[list[str]]:
    """Predicates in strata: negation and counts look at lower strata only."""
    dep = _depends(rules)
    level = dict.fromkeys(dep, 0)
    for _ in range(len(dep) + 1):
        changed = False
        for h, body in dep.items():
            for p, neg in body:
                if p in level and level[h] < level[p] + neg:
                    level[h], changed = level[p] + neg, True
        if not changed:
            return [[h for h in level if level[h] == k] for k in sorted(set(level.values()))]
    raise NotStratified("negation or counting within a cycle")


def classify(rules: list[Rule]) -> str:
    """fo, positive_recursive, stratified or well_founded: the least rung of the ladder that holds the program."""
    try:
        strata = stratify(rules)
    except NotStratified:
        return "well_founded"
    if not is_recursive(rules):
        return "fo"
    negated = any(neg and p in _depends(rules) for body in _depends(rules).values() for p, neg in body)
    return "stratified" if negated and len(strata) > 1 else "positive_recursive"


def _stratum(rules: list[Rule], env: dict[str, DataFrame], strategy: str, negative: dict[str, DataFrame] | None, most_rounds: int) -> dict[str, DataFrame]:
    heads = sorted({r.head.pred for r in rules})
    arity = {r.head.pred: len(r.head.args) for r in rules}
    recursive = is_recursive(rules)
    own = lambda p, r: [k for k, lit in enumerate(r.body) if isinstance(lit, Atom) and lit.pred in heads]

    def fresh(state: dict, deltas: dict | None) -> dict[str, DataFrame]:
        full, out = {**env, **state}, {}
        for p in heads:
            parts = []
            for r in (r for r in rules if r.head.pred == p):
                at = own(p, r)
                if deltas is not None and at:
                    parts += [compile_rule(r, full, negative, (k, deltas[r.body[k].pred])) for k in at]
                elif deltas is None:
                    parts.append(compile_rule(r, full, negative))
            if parts:
                out[p] = parts[0]
                for x in parts[1:]:
                    out[p] = out[p].union(x)
                out[p] = out[p].distinct()
        return out

    spark = next(iter(env.values())).sparkSession
    empty = {p: spark.createDataFrame([], ", ".join(f"c_{k} string" for k in range(arity[p]))) for p in heads}
    if not recursive:
        state: dict[str, DataFrame] = {}
        for p in _order(rules, heads):
            state |= {p: _apply([r for r in rules if r.head.pred == p], {**env, **state}, negative)}
        return state
    first = fresh(empty, None)
    empty = _typed(empty, first, lambda e: fresh(e, None))
    state = {p: written(x) for p, x in {**empty, **fresh(empty, None)}.items()}
    deltas = state
    for _ in range(most_rounds):
        found = fresh(state, deltas if strategy == "semi_naive" else None)
        new = {p: written(found[p].join(state[p], state[p].columns, "left_anti") if p in found else empty[p]) for p in heads}
        if all(n.isEmpty() for n in new.values()):
            return state
        state = {p: written(state[p].union(new[p])) for p in heads}
        deltas = new
    raise RuntimeError(f"no fixpoint in {most_rounds} rounds")


def _typed(empty: dict[str, DataFrame], found: dict[str, DataFrame], again) -> dict[str, DataFrame]:
    """Empty relations with the column types that the rules give, so recursion keeps the types of its base."""
    for _ in range(len(empty) + 1):
        kinds = {p: found[p].schema if p in found else e.schema for p, e in empty.items()}
        if all(kinds[p] == e.schema for p, e in empty.items()):
            break
        empty = {p: e.sparkSession.createDataFrame([], kinds[p]) for p, e in empty.items()}
        found = again(empty)
    return empty


def _apply(rules: list[Rule], env: dict[str, DataFrame], negative: dict[str, DataFrame] | None) -> DataFrame:
    out = compile_rule(rules[0], env, negative)
    for r in rules[1:]:
        out = out.union(compile_rule(r, env, negative))
    return out.distinct()


def _order(rules: list[Rule], heads: list[str]) -> list[str]:
    dep, done = _depends(rules), []
    while len(done) < len(heads):
        done += [h for h in heads if h not in done and all(p not in heads or p in done for p, _ in dep[h])][:1]
    return done


def evaluate(rules: list[Rule], env: dict[str, DataFrame], strategy: str = "semi_naive", most_rounds: int = 200) -> dict[str, DataFrame]:
    """All derived predicates of a stratified program."""
    state: dict[str, DataFrame] = {}
    for stratum in stratify(rules):
        state |= _stratum([r for r in rules if r.head.pred in stratum], {**env, **state}, strategy, None, most_rounds)
    return state


def well_founded(rules: list[Rule], env: dict[str, DataFrame], most_rounds: int = 100) -> tuple[dict[str, DataFrame], dict[str, DataFrame]]:
    """(true, undefined) rows of each derived predicate, by the alternating fixpoint.

    Under-estimates read negation against the last over-estimate and the other way round; both
    settle since one only grows and the other only shrinks.
    """
    heads = sorted({r.head.pred for r in rules})
    arity = {r.head.pred: len(r.head.args) for r in rules}
    spark = next(iter(env.values())).sparkSession
    under = {p: spark.createDataFrame([], ", ".join(f"c_{k} string" for k in range(arity[p]))) for p in heads}

    def least(against: dict[str, DataFrame]) -> dict[str, DataFrame]:
        return {p: written(x) for p, x in _stratum(rules, env, "semi_naive", {**env, **against}, most_rounds).items()}

    sizes = lambda s: [s[p].count() for p in heads]
    over = least(under)
    for _ in range(most_rounds):
        new_under = least(over)
        new_over = least(new_under)
        if sizes(new_under) == sizes(under) and sizes(new_over) == sizes(over):
            return new_under, {p: new_over[p].join(new_under[p], new_under[p].columns, "left_anti") for p in heads}
        under, over = new_under, new_over
    raise RuntimeError("alternation did not settle")
