"""From a query to its hit files: equality, lists, ranges, AND and OR over indexed columns, read off Catalyst's plan."""

from __future__ import annotations

from dataclasses import dataclass, replace
from decimal import Decimal

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..index import store
from ..index.keys import encode, order
from ..index.lookup import Locator, MetadataCache
from ..sources.lake import lake_files, open_files

#: Spark lists more explicit paths than this by a job of its own.
PATHS = 32


@dataclass
class PointPlan:
    """files: None is a plain scan."""

    files: list[str] | None
    strategy: str
    lookups: int = 0


class Planner:
    """Point queries over a lake with indexes {column: root}. Files of the lake that an index has not taken in yet are read
    by every query."""

    def __init__(self, spark: SparkSession, lake: DataFrame, roots: dict[str, str], cache: MetadataCache | None = None):
        self.spark, self.lake = spark, lake
        self.cache = cache or MetadataCache(True, True)
        self.locators = {c: Locator(r, c, self.cache) for c, r in roots.items()}
        self.handles = {c: store.load(r, c) for c, r in roots.items()}
        self.present = set(lake_files(lake))
        self.unknown = {c: self.present - set(store.read_registry(h.root, c, None).values()) for c, h in self.handles.items()}

    def whole(self, column: str, files: list[str] | None) -> set[str] | None:
        """Hit files that are still there, and the files that the index doesn't know; None is all."""
        return None if files is None else set(files) & self.present | self.unknown[column]

    def hits(self, column: str, value) -> set[str] | None:
        return self.found(column, encode(value, self.lake.schema[column].dataType))

    def found(self, column: str, key) -> set[str] | None:
        got = self.locators[column].locate(key)
        return None if got.level == "all" else self.whole(column, got.files)

    def many(self, column: str, keys: list) -> set[str]:
        return self.whole(column, [f for x in self.locators[column].locate_many(keys).values() for f in x])

    def span(self, column: str, low, high) -> set[str] | None:
        """Files of a closed range of keys; None where that takes as many reads as the lake has files."""
        return self.whole(column, self.locators[column].locate_range(low, high, self.handles[column].n_files))

    def rebind(self, files: set[str] | list[str] | None) -> tuple[DataFrame, PointPlan]:
        """The lake over hit files alone; a plain scan where that reads no more."""
        h = next(iter(self.handles.values()))
        if files is None or len(files) + 3 >= h.n_files and len(files):
            return self.lake, PointPlan(None, "scan")
        if len(files) <= PATHS:
            return open_files(self.spark, h.schema, h.lake, sorted(files), h.fmt), PointPlan(sorted(files), "paths")
        path = self.spark._jvm.org.apache.hadoop.fs.Path
        uris = [path(f).toUri().toString() for f in files]  # encoded as _metadata has them
        short = ["file:/" + u[len("file:") :].lstrip("/") if u.startswith("file:") else u for u in uris]
        names = short + ["file:///" + u[len("file:/") :] for u in short if u.startswith("file:/")]  # scans use either form
        return self.lake.where(F.col("_metadata.file_path").isin(*names)), PointPlan(sorted(files), "metadata")

    def point_query(self, column: str, value) -> DataFrame:
        if value is None:
            return self.lake.where(F.col(column).isNull())
        return self.rebind(self.hits(column, value))[0].where(F.col(column) == F.lit(value))

    def point_in(self, column: str, values: list) -> DataFrame:
        t = self.lake.schema[column].dataType
        return self.rebind(self.many(column, [encode(v, t) for v in values]))[0].where(F.col(column).isin(*values))

    def point_range(self, column: str, low, high) -> DataFrame:
        t = self.lake.schema[column].dataType
        return self.rebind(self.span(column, encode(low, t), encode(high, t)))[0].where(F.col(column).between(low, high))

    def point_all(self, values: dict) -> DataFrame:
        """Conjunction: hit sets meet; columns without an index stay as filters."""
        files = None
        for c, v in values.items():
            if c in self.handles and (got := self.hits(c, v)) is not None:
                files = got if files is None else files & got
        df = self.rebind(files)[0]
        for c, v in values.items():
            df = df.where(F.col(c) == F.lit(v))
        return df

    def point_any(self, values: dict) -> DataFrame:
        """Disjunction: hit sets unite; one column without an index means a scan."""
        parts = [self.hits(c, v) if c in self.handles else None for c, v in values.items()]
        df = self.rebind(None if None in parts else set().union(*parts))[0]
        cond = F.lit(False)
        for c, v in values.items():
            cond = cond | (F.col(c) == F.lit(v))
        return df.where(cond)

    # --- SQL: predicates come from the optimized plan, so folding and coercion are Catalyst's

    def run(self, sql: str) -> tuple[DataFrame, PointPlan]:
        """sql names the lake as {lake}. The same text runs over the hit files, with its predicate."""
        df = self.spark.sql(sql, lake=self.lake)
        plan = self.classify(df)
        return self.spark.sql(sql, lake=self.rebind(None if plan.files is None else set(plan.files))[0]), plan

    def classify(self, df: DataFrame) -> PointPlan:
        """What a query over the lake has to read of it. The lake is rebound wherever the query names it, so each place
        where it is scanned has a say: the files are those of all places together, and one place without a usable
        predicate means a scan."""
        places: list[set[str] | None] = []
        self._walk(df._jdf.queryExecution().optimizedPlan(), [], places)
        files = None if None in places else set().union(*places)
        return replace(self.rebind(files)[1], lookups=sum(p is not None for p in places))

    def _walk(self, node, conditions: list, places: list) -> None:
        """Only filters count between which and the scan there is nothing but filters and projections: below a window, a
        limit or an aggregate fewer files would make other rows."""
        name = node.getClass().getSimpleName()
        if name == "LogicalRelation":
            if self._is_lake(node):
                places.append(self._files(conditions, {a.exprId().id(): a for a in elements(node.output())}))
        elif name == "Filter":
            self._walk(node.child(), [*conditions, node.condition()], places)
        elif name == "Project" and node.deterministic():
            self._walk(node.child(), conditions, places)
        else:
            for child in elements(node.children()):
                self._walk(child, [], places)
        for inner in elements(node.subqueries()):
            self._walk(inner, [], places)

    def _is_lake(self, node) -> bool:
        own = getattr(self, "_roots", None)
        roots = lambda df: sorted(p.toString() for p in elements(df.location().rootPaths()))
        if own is None:
            relation = self.lake._jdf.queryExecution().analyzed()
            while relation.getClass().getSimpleName() != "LogicalRelation":
                relation = elements(relation.children())[0]
            own = self._roots = roots(relation.relation())
        return node.relation().getClass().getSimpleName() == "HadoopFsRelation" and roots(node.relation()) == own

    def _files(self, conditions: list, columns: dict) -> set[str] | None:
        """Files of a conjunction: those that all its usable parts allow. Bounds of a column make one range."""
        out, spans, todo = None, {}, list(conditions)
        while todo:
            c = todo.pop()
            if c.getClass().getSimpleName() == "And":
                todo += [c.left(), c.right()]
                continue
            if bound := self._bound(c, columns):
                column, low, high = bound
                spans.setdefault(column, []).append((low, high))
                continue
            got = self._condition(c, columns)
            out = got if out is None else out if got is None else out & got
        for column, bounds in spans.items():
            lows, highs = ([x[i] for x in bounds if x[i] is not None] for i in (0, 1))
            got = self.span(column, max(lows, key=order, default=None), min(highs, key=order, default=None))
            out = got if out is None else out if got is None else out & got
        return out

    def _condition(self, c, columns: dict) -> set[str] | None:
        name = c.getClass().getSimpleName()
        if name == "And":
            return self._files([c], columns)
        if name == "Or":
            a, b = (self._files([x], columns) for x in (c.left(), c.right()))
            return None if a is None or b is None else a | b
        if name in ("EqualTo", "EqualNullSafe"):
            column, key = self._compared(c, columns)[:2]
            return self.found(column, key) if column else None
        if name in ("In", "InSet"):
            column = self._column(c.value() if name == "In" else c.child(), columns)
            values = elements(c.list()) if name == "In" else list(elements(c.hset().toSeq()))
            if column is None or name == "In" and any(v.getClass().getSimpleName() != "Literal" for v in values):
                return None
            keys = [self._key(column, v.value() if name == "In" else v) for v in values]
            keys = [k for k, v in zip(keys, values, strict=True) if (v.value() if name == "In" else v) is not None]
            return None if None in keys else self.many(column, keys)
        return None

    def _bound(self, c, columns: dict) -> tuple | None:
        """(column, low, high) of a comparison or a prefix. Bounds are closed: a file too many does no harm."""
        name = c.getClass().getSimpleName()
        if name == "StartsWith":
            column, key, turned = self._compared(c, columns)
            return (column, key, after_prefix(key)) if column and not turned else None
        if name not in ("GreaterThan", "GreaterThanOrEqual", "LessThan", "LessThanOrEqual"):
            return None
        column, key, turned = self._compared(c, columns)
        if column is None:
            return None
        return (column, key, None) if name.startswith("Greater") != turned else (column, None, key)

    def _compared(self, c, columns: dict) -> tuple:
        """(column, key, whether the literal is on the left) of a comparison of an indexed column and a literal."""
        left, right = c.left(), c.right()
        turned = left.getClass().getSimpleName() == "Literal"
        if turned:
            left, right = right, left
        column = self._column(left, columns)
        if column is None or right.getClass().getSimpleName() != "Literal" or right.value() is None:
            return None, None, turned
        key = self._key(column, right.value())
        return (None if key is None else column), key, turned

    def _column(self, c, columns: dict) -> str | None:
        """The indexed column that an expression is, by its identity in the scan, not by its name."""
        if c.getClass().getSimpleName() != "AttributeReference" or c.exprId().id() not in columns:
            return None
        name = columns[c.exprId().id()].name()
        text = c.dataType().simpleString()
        return name if name in self.handles and self.handles[name].expr == name and not ("collate" in text and text != "string") else None

    def _key(self, column: str, raw):
        """Catalyst's value of a literal as a key; None where it has none."""
        if raw is None:
            return None
        kind, t = self.handles[column].kind, self.lake.schema[column].dataType
        if isinstance(t, T.DecimalType):
            scaled = Decimal(str(raw.toString() if hasattr(raw, "toString") else raw)).scaleb(t.scale)
            return int(scaled) if scaled == int(scaled) else None
        return int(raw) if kind == "long" else float(raw) + 0.0 if kind == "double" else raw.toString() if hasattr(raw, "toString") else str(raw)


def elements(seq) -> list:
    return [seq.apply(i) for i in range(seq.size())]


def after_prefix(text: str) -> str | None:
    """The first string in code point order that is above all that start with the given one; None if there is none."""
    text = text.rstrip("\U0010ffff")
    if not text:
        return None
    code = ord(text[-1]) + 1
    return text[:-1] + chr(0xE000 if code == 0xD800 else code)


def explain_point_query(planner: Planner, sql: str) -> dict:
    df, plan = planner.run(sql)
    n = next(iter(planner.handles.values())).n_files
    h = n if plan.files is None else len(plan.files)
    return {"strategy": plan.strategy, "files_read": h, "n_files": n, "predicted": n / (h + 3) if plan.files is not None else 1.0}
