"""Sources with declared query capabilities, and what a planner may push to them."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, InputPartition


@dataclass(frozen=True)
class Predicate:
    """attribute op value; op is one of =, <, <=, >, >=, in."""

    attr: str
    op: str
    value: object

    def column(self) -> Column:
        c = F.col(self.attr)
        return c.isin(*self.value) if self.op == "in" else {"=": c == self.value, "<": c < self.value, "<=": c <= self.value, ">": c > self.value, ">=": c >= self.value}[self.op]


@dataclass
class Source:
    """A registered source: class extents and capabilities (class -> attribute -> operators it evaluates)."""

    name: str
    extents: dict[str, Callable[[], DataFrame]]
    keys: dict[str, str]
    pushable: dict[str, dict[str, frozenset]] = field(default_factory=dict)
    required: dict[str, frozenset] = field(default_factory=dict)
    templates: dict[str, Callable[..., DataFrame]] = field(default_factory=dict)
    #: Logic rules over inputs (predicate -> class and columns), and the columns of the classes they derive.
    rules: list = field(default_factory=list)
    inputs: dict[str, tuple[str, tuple[str, ...]]] = field(default_factory=dict)
    derived: dict[str, tuple[str, ...]] = field(default_factory=dict)
    #: Checks that give rows of the class ic, by name.
    constraints: dict[str, Callable[[], DataFrame]] = field(default_factory=dict)

    def capabilities(self, spark: SparkSession) -> DataFrame:
        """src, cls, kind, attr, mode."""
        rows = [(self.name, c, "key", k, "browse") for c, k in self.keys.items()]
        rows += [(self.name, c, "bind", a, op) for c, attrs in self.pushable.items() for a, ops in attrs.items() for op in sorted(ops)]
        rows += [(self.name, c, "required", a, "bound") for c, attrs in self.required.items() for a in sorted(attrs)]
        rows += [(self.name, t, "template", "", "call") for t in self.templates]
        return spark.createDataFrame(rows, "src string, cls string, kind string, attr string, mode string")

    def values(self) -> DataFrame:
        """src, cls, attr, n_values: how many values the key and each pushable attribute of a class take in its extent, counted in one pass."""
        found = []
        for cls, key in self.keys.items():
            attrs = sorted({key, *self.pushable.get(cls, {})})
            counts = self.extents[cls]().agg(*[F.count_distinct(a).alias(a) for a in attrs])
            each = F.explode(F.array(*[F.struct(F.lit(a).alias("attr"), F.col(a).alias("n_values")) for a in attrs]))
            found.append(counts.select(each.alias("v")).select(F.lit(self.name).alias("src"), F.lit(cls).alias("cls"), "v.attr", "v.n_values"))
        return reduce(DataFrame.unionByName, found)

    def call(self, template: str, **slots) -> DataFrame:
        """A query template with its slots bound."""
        if template not in self.templates:
            raise ValueError(f"{self.name} has no template {template}; it has {sorted(self.templates)}")
        return self.templates[template](**slots)

    def virtual(self, cls: str) -> DataFrame:
        """A class that the source's rules derive from its extents."""
        from ..plans.rules import evaluate

        env = {p: self.extents[c]().select(*columns) for p, (c, columns) in self.inputs.items()}
        return evaluate(self.rules, env)[cls].toDF(*self.derived[cls])

    def split(self, cls: str, preds: list[Predicate]) -> tuple[list[Predicate], list[Predicate]]:
        """(pushed, residual): what the source evaluates, and what is left to the mediator."""
        ok = self.pushable.get(cls, {})
        pushed = [p for p in preds if p.op in ok.get(p.attr, ())]
        return pushed, [p for p in preds if p not in pushed]

    def query(self, cls: str, preds: list[Predicate] = (), pushdown: bool = True) -> tuple[DataFrame, DataFrame]:
        """(what the source sends, what remains after the mediator's predicates)."""
        pushed, residual = self.split(cls, list(preds)) if pushdown else ([], list(preds))
        missing = self.required.get(cls, frozenset()) - {p.attr for p in pushed if p.op in ("=", "in")}
        if missing:
            raise ValueError(f"{self.name}.{cls} needs {sorted(missing)} bound")
        sent = self.extents[cls]()
        for p in pushed:
            sent = sent.where(p.column())
        left = sent
        for p in residual:
            left = left.where(p.column())
        return sent, left

    def browse(self, cls: str, after=None, limit: int = 100) -> DataFrame:
        """The next instances by key: a page, in key order."""
        df, key = self.extents[cls](), self.keys[cls]
        if after is not None:
            df = df.where(F.col(key) > after)
        return df.orderBy(key).limit(limit)

    def aggregate(self, cls: str, preds: list[Predicate], by: list[str], *aggs: Column) -> DataFrame:
        """A computation pushed to the source: only groups travel."""
        return self.query(cls, preds)[1].groupBy(*by).agg(*aggs)


def feasible_order(goals: dict[str, tuple[frozenset, frozenset]], bound: frozenset = frozenset()) -> list[str]:
    """An order of sub-goals in which each has its required variables bound.

    goals: name -> (required, produced).  Of the goals that can run, those that need most
    bound variables run first; ValueError if none can.
    """
    left, order, have = dict(goals), [], set(bound)
    while left:
        ready = [g for g, (need, _) in left.items() if need <= have]
        if not ready:
            raise ValueError(f"no feasible order for {sorted(left)}")
        g = max(sorted(ready), key=lambda g: len(left[g][0] | (left[g][1] & have)))
        have |= left.pop(g)[1]
        order.append(g)
    return order


class RowsSource(DataSource):
    """A Spark data source of limited capability: it evaluates equality on its declared attributes only.

    Options: path (a parquet file the worker can read), schema (DDL), bindable (names).
    """

    @classmethod
    def name(cls) -> str:
        return "limited_rows"

    def schema(self) -> str:
        return self.options["schema"]

    def reader(self, schema) -> DataSourceReader:
        return _RowsReader(self.options["path"], [f.name for f in schema.fields], [b for b in self.options.get("bindable", "").split(",") if b])


class _RowsReader(DataSourceReader):
    def __init__(self, path: str, columns: list[str], bindable: list[str]):
        self.path, self.columns, self.bindable, self.bound = path, columns, bindable, []

    def pushFilters(self, filters: list) -> Iterator:  # noqa: N802
        for f in filters:
            if isinstance(f, EqualTo) and len(f.attribute) == 1 and f.attribute[0] in self.bindable:
                self.bound.append((f.attribute[0], "=", f.value))
            else:
                yield f

    def partitions(self) -> list[InputPartition]:
        """One for each row group, so a large file is read by many tasks."""
        with self._open() as f:
            return [InputPartition(k) for k in range(f.num_row_groups)] or [InputPartition(None)]

    def _open(self):
        import pyarrow.parquet as pq
        from pyarrow.fs import FileSystem

        store, inside = FileSystem.from_uri(self.path) if "://" in self.path else FileSystem.from_uri(f"file://{self.path}")
        return pq.ParquetFile(store.open_input_file(inside))

    def read(self, partition: InputPartition) -> Iterator:
        import pyarrow.compute as pc

        if partition.value is None:
            return
        needed = [*self.columns, *[a for a, _, _ in self.bound if a not in self.columns]]
        with self._open() as f:
            for batch in f.iter_batches(row_groups=[partition.value], columns=needed):
                for attr, _, value in self.bound:
                    batch = batch.filter(pc.equal(batch.column(attr), value))
                if len(batch):
                    yield batch.select(self.columns)
