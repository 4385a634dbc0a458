"""Evaluating parsed queries: graph patterns by reduce-then-join, the rest as DataFrame operators.

Variables bound by patterns are id columns; results of BIND, aggregates and
VALUES over plain literals are value columns.  An id is decoded only for the
filters, orders and aggregates that need its value.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from itertools import product

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import TAGS, Graph, TriplePattern, term
from ..plans import engine
from ..storage import fresh_path
from .parser import AGGREGATES, Call, Group, Literal, Name, Path, SelectQuery, Variable, parse


@dataclass
class Rows:
    """A bag of solutions; ``values`` are the columns that hold values rather than ids."""

    df: DataFrame
    values: set[str] = field(default_factory=set)
    #: Filters that read variables of the enclosing group.
    lifted: list = field(default_factory=list)

    @property
    def columns(self) -> list[str]:
        return self.df.columns


class Evaluator:
    """``max_path``, if given, is the number of steps of a repeated path beyond which an error is raised."""

    def __init__(self, g: Graph, max_path: int | None = None, **options):
        self.g, self.max_path, self.options, self._fresh = g, max_path, options, 0

    def fresh(self) -> str:
        self._fresh += 1
        return f"_h{self._fresh}"

    # Terms.
    def name_id(self, name: Name) -> int:
        if name.text in self.g.names:
            return self.g.names[name.text]
        kind, _, key = name.text.partition(":")
        if kind in TAGS and key.isdigit():
            return term(kind, int(key))
        return -1  # a term the graph does not know

    def literal_ids(self, x: Literal) -> list[int]:
        """The ids of all spellings of a literal's value: a few, whatever the graph's size."""
        if self.g.terms is None:
            return []
        same = F.col("num") == x.num if x.num is not None else (F.col("lex") == x.lex) & (F.col("lang") == x.lang)
        return sorted(r[0] for r in self.g.terms.where(same).select("id").collect())

    def element(self, x) -> int | str:
        """An id or a variable's name; -1 for a literal that the graph does not know."""
        if isinstance(x, Literal):
            return next(iter(self.literal_ids(x)), -1)
        return x.name if isinstance(x, Variable) else self.name_id(x)

    def spelled(self, x, seeds: dict[str, DataFrame]) -> int | str:
        """As :meth:`element`, but a literal of several ids is a hidden variable bound to them."""
        if isinstance(x, Literal) and len(found := self.literal_ids(x)) > 1:
            name = self.fresh()
            seeds[name] = self.g.spark.createDataFrame([(i,) for i in found], "id long")
            return name
        return self.element(x)

    # Groups.
    def group(self, group: Group, outer: frozenset[str] = frozenset()) -> Rows:
        """The solutions of a group; filters that read ``outer`` variables are left to the enclosing join."""
        patterns, loops, spellings = [], [], {}
        for s, p, o in group.triples:
            if isinstance(p, Path) and p.repeated:
                loops.append((s, p, o))
            elif isinstance(p, Path):
                inner = [s, *[Variable(self.fresh()) for _ in p.steps[1:]], o]
                patterns += [TriplePattern(self.element(a), self.element(q), self.spelled(b, spellings)) for a, q, b in zip(inner, p.steps, inner[1:], strict=False)]
            else:
                patterns.append(TriplePattern(self.element(s), self.element(p), self.spelled(o, spellings)))
        seeds, filters = self.seeds(group, patterns)
        rows = Rows(engine.answer(self.g, patterns, seeds=seeds | spellings, **self.options)) if patterns else None
        for s, p, o in loops:
            rows = self.join(rows, self.closure(s, p, o))
        for part in group.parts:
            rows = self.part(rows, part, outer)
        rows = rows or Rows(self.g.spark.range(1).select())
        lifted = [f for f in filters if (variables_in(f) - set(rows.columns)) & outer]
        for f in filters:
            if f not in lifted:
                rows = self.filter(rows, f)
        hidden = [c for c in rows.columns if c.startswith("_h")]
        return Rows(rows.df.drop(*hidden), rows.values, lifted)

    def seeds(self, group: Group, patterns: list[TriplePattern]) -> tuple[dict[str, DataFrame], list]:
        """Filters over one object variable become its first binding set; the others stay filters."""
        objects = {tp.o for tp in patterns if isinstance(tp.o, str)}
        seeds, left = {}, []
        for f in group.filters:
            names = variables_in(f)
            if self.g.terms is not None and len(names) == 1 and names <= objects and comparable(f):
                v = next(iter(names))
                own = self.g.terms.select("id", *[F.col(c).alias(f"{v}.{c}") for c in ("lex", "num", "datatype", "lang", "ts")])
                ids = own.where(self.expr(f, {v}, set())).select("id")
                seeds[v] = ids if v not in seeds else seeds[v].join(ids, "id", "left_semi")
            else:
                left.append(f)
        for part in group.parts:
            if part[0] == "values" and len(part[1]) == 1 and part[1][0] in {v for tp in patterns for v in tp.variables} and all(isinstance(r[0], Name) for r in part[2]):
                ids = self.g.spark.createDataFrame([(self.name_id(r[0]),) for r in part[2]], "id long")
                v = part[1][0]
                seeds[v] = ids if v not in seeds else seeds[v].join(ids, "id", "left_semi")
        return seeds, left

    def join(self, left: Rows | None, right: Rows, how: str = "inner") -> Rows:
        if left is None:
            return right
        shared = [c for c in left.columns if c in right.columns]
        if how == "minus" and not shared:
            return left
        kind = {"inner": "inner", "optional": "left", "minus": "left_anti", "not_exists": "left_anti", "exists": "left_semi"}[how]
        values = left.values | (right.values if kind in ("inner", "left") else set())
        if right.lifted and how != "minus":
            return Rows(self.conditional(left, right, shared, kind), values)
        if not shared:
            df = left.df.crossJoin(right.df) if kind == "inner" else left.df.join(right.df, F.lit(True), kind)
        else:
            df = left.df.join(right.df, shared, kind)
        return Rows(df, values)

    def conditional(self, left: Rows, right: Rows, shared: list[str], kind: str) -> DataFrame:
        """A join whose condition holds the right side's filters over variables of both sides."""
        used = set().union(*map(variables_in, right.lifted))
        ours = self.decoded(left, used)
        theirs = self.decoded(Rows(right.df, right.values), used - set(shared))
        theirs = theirs.withColumnsRenamed({c: f"_theirs.{c}" for c in shared})
        condition = F.lit(True)
        for c in shared:
            condition = condition & (F.col(f"`{c}`") == F.col(f"`_theirs.{c}`"))
        for f in right.lifted:
            condition = condition & self.expr(f, set(left.columns) | set(right.columns), left.values | right.values)
        joined = ours.join(theirs, condition, kind)
        new = [c for c in right.columns if c not in shared] if kind in ("inner", "left") else []
        return joined.select(*[F.col(f"`{c}`") for c in [*left.columns, *new]])

    def part(self, rows: Rows | None, part: tuple, outer: frozenset[str] = frozenset()) -> Rows:
        kind = part[0]
        if kind == "union":
            arms = [self.group(a) for a in part[1]]
            df = arms[0].df
            for a in arms[1:]:
                df = df.unionByName(a.df, allowMissingColumns=True)
            return self.join(rows, Rows(df, set().union(*[a.values for a in arms])))
        if kind == "bind":
            rows = rows or Rows(self.g.spark.range(1).select())
            decoded = self.decoded(rows, variables_in(part[1]))
            df = decoded.withColumn(part[2], self.expr(part[1], set(rows.columns), rows.values))
            return Rows(df.select(*[F.col(f"`{c}`") for c in [*rows.columns, part[2]]]), rows.values | {part[2]})
        if kind == "values":
            return self.join(rows, self.values(part[1], part[2]))
        if kind == "select":
            return self.join(rows, self.select(part[1]))
        seen = frozenset() if kind == "minus" else outer | frozenset(rows.columns if rows else ())
        return self.join(rows, self.group(part[1], seen), kind)

    def values(self, names: list[str], table: list[tuple]) -> Rows:
        """Inline rows; names are ids, literals are looked up as ids of the graph, a row for each spelling."""
        ids = lambda x: [None] if x is None else (self.literal_ids(x) or [-1]) if isinstance(x, Literal) else [self.element(x)]
        rows = [found for r in table for found in product(*map(ids, r))]
        return Rows(F.broadcast(self.g.spark.createDataFrame(rows, ", ".join(f"`{n}` long" for n in names))))

    def closure(self, s, p: Path, o) -> Rows:
        """One or more steps along a label, followed until a step reaches no new pair.

        Each step's new pairs are written once, as a folder of their own; what was
        reached before is the scan of those folders.
        """
        edges = self.g.layout("p").where(F.col("p") == self.element(p.steps[0])).select("s", "o")
        path, schema = fresh_path(self.g.spark, "closure"), "s long, o long"
        scan = lambda *numbers: self.g.spark.read.schema(schema).parquet(*[f"{path}/{i}" for i in numbers])
        a, b = self.element(s), self.element(o)
        (edges if isinstance(a, str) else edges.where(F.col("s") == a)).distinct().write.parquet(f"{path}/0")
        done = 0
        while not scan(done).isEmpty():
            if self.max_path is not None and done + 1 >= self.max_path:
                raise OverflowError(f"a repeated path is longer than {self.max_path} steps")
            step = scan(done).select("s", F.col("o").alias("_m")).join(edges.select(F.col("s").alias("_m"), "o"), "_m").select("s", "o").distinct()
            step.join(scan(*range(done + 1)), ["s", "o"], "left_anti").write.parquet(f"{path}/{done + 1}")
            done += 1
        reached = scan(*range(done + 1))
        if not isinstance(b, str):
            reached = reached.where(F.col("o") == b)
        if a == b and isinstance(a, str):
            reached = reached.where("s = o").select("s")
        columns = [F.col(c).alias(x) for c, x in (("s", a), ("o", b)) if isinstance(x, str) and c in reached.columns]
        return Rows(reached.select(*columns))

    # Expressions.
    def decoded(self, rows: Rows, names: set[str]) -> DataFrame:
        """Rows with ``v.lex``, ``v.num``, ... beside each id column that an expression reads."""
        df = rows.df
        for v in sorted(names & set(rows.columns) - rows.values):
            if self.g.terms is not None:
                own = self.g.terms.select(F.col("id").alias(v), *[F.col(c).alias(f"{v}.{c}") for c in ("lex", "num", "datatype", "lang", "ts")])
                df = df.join(own, v, "left")
            else:
                df = df.withColumns({f"{v}.{c}": F.lit(None).cast(t) for c, t in (("lex", "string"), ("num", "double"), ("datatype", "string"), ("lang", "string"), ("ts", "timestamp"))})
        return df

    def filter(self, rows: Rows, f) -> Rows:
        df = self.decoded(rows, variables_in(f)).where(self.expr(f, set(rows.columns), rows.values))
        return Rows(df.select(*[F.col(f"`{c}`") for c in rows.columns]), rows.values)

    def expr(self, x, ids: set[str], values: set[str], want: str = "num") -> Column:
        """A Spark expression; an id variable reads as its number, or its text where ``want`` is 'lex'."""
        if isinstance(x, Variable):
            if x.name in values:
                return F.col(f"`{x.name}`")
            return F.col(f"`{x.name}.{want}`") if x.name in ids else F.lit(None)
        if isinstance(x, Literal):
            return F.lit(x.num) if x.num is not None else F.lit(x.lex)
        if isinstance(x, Name):
            return F.lit(self.name_id(x))
        go = lambda a, w=want: self.expr(a, ids, values, w)
        name, args = x.name, x.args
        if name in ("&&", "||"):
            return go(args[0]) & go(args[1]) if name == "&&" else go(args[0]) | go(args[1])
        if name == "!":
            return ~go(args[0])
        if name in ("=", "!=", "<", ">", "<=", ">="):
            return self.compare(name, *args, ids, values)
        if name == "IN":
            parts = [self.compare("=", args[0], a, ids, values) for a in args[1:]]
            out = parts[0]
            for p in parts[1:]:
                out = out | p
            return out
        if name in "+-*/":
            a, b = go(args[0]), go(args[1])
            return {"+": a + b, "-": a - b, "*": a * b, "/": F.try_divide(a, b)}[name]
        text = lambda a: go(a, "lex")
        if name == "BOUND":
            return F.col(f"`{args[0].name}`").isNotNull() if args[0].name in ids | values else F.lit(False)
        if name in ("LANG", "DATATYPE"):
            return F.col(f"`{args[0].name}.{name.lower()}`")
        if name == "YEAR":
            return F.year(go(args[0], "ts"))
        simple = {"STR": lambda a: a, "STRLEN": F.char_length, "UCASE": F.upper, "LCASE": F.lower}
        if name in simple:
            return simple[name](text(args[0]))
        if name == "ABS":
            return F.abs(go(args[0]))
        if name == "REGEX":
            pattern = text(args[1]) if len(args) < 3 else F.concat(F.lit("(?i)"), text(args[1]))
            return F.regexp_like(text(args[0]), pattern)
        return {"STRSTARTS": F.startswith, "CONTAINS": F.contains}[name](text(args[0]), text(args[1]))

    def compare(self, op: str, a, b, ids: set[str], values: set[str]) -> Column:
        plain = lambda x: isinstance(x, Variable) and x.name in ids and x.name not in values
        if op in ("=", "!=") and (plain(a) or isinstance(a, Name)) and (plain(b) or isinstance(b, Name)):
            left, right = (F.col(f"`{x.name}`") if plain(x) else F.lit(self.name_id(x)) for x in (a, b))
        else:
            textual = any(isinstance(x, Literal) and x.num is None or isinstance(x, Call) and x.name in ("STR", "LANG", "DATATYPE", "UCASE", "LCASE") for x in (a, b))
            left, right = (self.expr(x, ids, values, "lex" if textual else "num") for x in (a, b))
        return {"=": left == right, "!=": left != right, "<": left < right, ">": left > right, "<=": left <= right, ">=": left >= right}[op]

    # Query forms.
    def select(self, q: SelectQuery) -> Rows:
        rows = self.group(q.where)
        calls = [e for e, _ in q.items if has_aggregate(e)] + [h for h in q.having if has_aggregate(h)]
        if q.group_by or calls:
            rows = self.grouped(rows, q)
        else:
            for e, name in q.items:
                if not isinstance(e, Variable) or e.name != name:
                    rows = self.part(rows, ("bind", e, name))
        if q.order_by:
            used = set().union(*[variables_in(e) for e, _ in q.order_by])
            keys = []
            df = self.decoded(rows, used)
            for e, down in q.order_by:
                both = [self.expr(e, set(rows.columns), rows.values, w) for w in ("num", "lex")] if isinstance(e, Variable) and e.name not in rows.values else [self.expr(e, set(rows.columns), rows.values)]
                both += [F.col(f"`{e.name}`")] if isinstance(e, Variable) and e.name not in rows.values else []
                keys += [k.desc() if down else k.asc() for k in both]
            rows = Rows(df.orderBy(*keys).select(*[F.col(f"`{c}`") for c in rows.columns]), rows.values)
        names = [n for _, n in q.items] or [c for c in rows.columns]
        df = rows.df.select(*[F.col(f"`{n}`") if n in rows.columns else F.lit(None).cast("long").alias(n) for n in names])
        if q.distinct:
            df = df.dropDuplicates()
        if q.offset:
            df = df.offset(q.offset)
        if q.limit is not None:
            df = df.limit(q.limit)
        return Rows(df, rows.values & set(names))

    def grouped(self, rows: Rows, q: SelectQuery) -> Rows:
        used = set().union(set(), *[variables_in(e) for e, _ in q.items], *[variables_in(h) for h in q.having])
        df = self.decoded(rows, used)
        made, outs = {}, []

        def lift(e):
            if isinstance(e, Call) and e.name in AGGREGATES:
                if e not in made:
                    made[e] = self.fresh()
                return Variable(made[e])
            return Call(e.name, tuple(map(lift, e.args)), e.distinct) if isinstance(e, Call) else e

        items = [(lift(e), n) for e, n in q.items]
        having = [lift(h) for h in q.having]
        for call, name in made.items():
            outs.append(self.aggregate(call, rows).alias(name))
        grouped = df.groupBy(*[F.col(f"`{v}`") for v in q.group_by]).agg(*outs) if outs else df.select(*[F.col(f"`{v}`") for v in q.group_by]).distinct()
        out = Rows(grouped, (rows.values & set(q.group_by)) | set(made.values()))
        for h in having:
            out = self.filter(out, h)
        for e, n in items:
            if not isinstance(e, Variable) or e.name != n:
                out = self.part(out, ("bind", e, n))
        return Rows(out.df.drop(*made.values()), out.values - set(made.values()))

    def aggregate(self, call: Call, rows: Rows) -> Column:
        if not call.args:
            return F.count(F.lit(1))
        x = call.args[0]
        plain = isinstance(x, Variable) and x.name in rows.columns and x.name not in rows.values
        raw = F.col(f"`{x.name}`") if plain else self.expr(x, set(rows.columns), rows.values)
        value = self.expr(x, set(rows.columns), rows.values)
        if call.name == "COUNT":
            return F.count_distinct(raw) if call.distinct else F.count(raw)
        if call.name == "SAMPLE":
            return F.any_value(raw)
        if call.name == "GROUP_CONCAT":
            gather = F.collect_set if call.distinct else F.collect_list
            return F.array_join(F.sort_array(gather(self.expr(x, set(rows.columns), rows.values, "lex"))), " ")
        if call.name == "AVG" and call.distinct:
            return F.try_divide(F.sum_distinct(value), F.count_distinct(value))
        return {"SUM": F.sum_distinct if call.distinct else F.sum, "AVG": F.avg, "MIN": F.min, "MAX": F.max}[call.name](value)

    def run(self, q: SelectQuery) -> DataFrame:
        if q.form == "select":
            return self.select(q).df
        if q.form == "ask":
            return self.g.spark.createDataFrame([(not self.group(q.where).df.limit(1).isEmpty(),)], "answer boolean")
        if q.form == "describe":
            x = self.element(q.items[0])
            return self.g.layout("s").where(F.col("s") == x).unionByName(self.g.layout("o").where(F.col("o") == x)).dropDuplicates()
        rows = self.group(q.where)
        column = lambda x: F.col(f"`{x.name}`") if isinstance(x, Variable) else F.lit(self.element(x)).cast("long")
        made = [F.struct(*[column(x).alias(pos) for x, pos in zip(t, "spo", strict=True)]) for t in q.template]
        return rows.df.select(F.inline(F.array(*made))).where("s IS NOT NULL AND p IS NOT NULL AND o IS NOT NULL").dropDuplicates()


def variables_in(x) -> set[str]:
    if isinstance(x, Variable):
        return {x.name}
    return set().union(set(), *map(variables_in, x.args)) if isinstance(x, Call) else set()


def has_aggregate(x) -> bool:
    return isinstance(x, Call) and (x.name in AGGREGATES or any(map(has_aggregate, x.args)))


def comparable(x) -> bool:
    """Whether a filter reads only a term's value, so that it can be put to the terms themselves."""
    if isinstance(x, Call):
        return x.name != "BOUND" and all(map(comparable, x.args))
    return not isinstance(x, Name)


def query(g: Graph, text: str, **options) -> DataFrame:
    """The result of a query text: id columns, and value columns for computed items."""
    return Evaluator(g, **options).run(parse(text))


__all__ = ["Evaluator", "query"]
