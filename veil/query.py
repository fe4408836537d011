"""Queries over the original schema, run plain or split between an encrypted cloud half and a trusted half.

A query is a list of steps. The planner takes them in order: as long as the columns' schemes admit a step it is built on
encrypted columns (names anonymised, constants encrypted on the trusted side); the first step that they don't admit, and all
behind it, run on the trusted side over decrypted rows (split execution). Sums and products are taken in the cloud and cross as
ciphertexts: values and net id rows. The cloud's half is a plan of its own whose result is written before it is read by the
trusted half, so no cloud plan ever holds a key.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass, replace
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from veil import agg as A
from veil import ir, maskprod, properties, rules
from veil.arith import P, add64, generator_power, mul64, mulmod, powmod, sub64, sum64
from veil.baselines import elgamal, paillier
from veil.compact import Features
from veil.ir import Agg, Bin, Cmp, Col, Expr, HasWord, If, In, IsNull, Lit, Logic, Not
from veil.prf import prf
from veil.vault import Spec, Vault

OPS: dict[str, Callable] = {
    "=": lambda a, b: a == b, "<>": lambda a, b: a != b, "<": lambda a, b: a < b, "<=": lambda a, b: a <= b, ">": lambda a, b: a > b, ">=": lambda a, b: a >= b,
    "+": lambda a, b: a + b, "-": lambda a, b: a - b, "*": lambda a, b: a * b,
}
FLIP = {"=": "=", "<>": "<>", "<": ">", "<=": ">=", ">": "<", ">=": "<="}
#: schemes that admit a comparison, cheapest first
EQUALITY, ORDER = ("public", "det", "ord"), ("public", "ord")


class Unsupported(Exception):
    """No scheme of the columns admits the operation: the query is split here."""


@dataclass(frozen=True)
class Step:
    kind: str
    args: tuple


@dataclass(frozen=True)
class Q:
    steps: tuple[Step, ...] = ()

    @staticmethod
    def table(name: str, prefix: str = "") -> Q:
        return Q((Step("scan", (name, prefix)),))

    def _then(self, kind: str, *args) -> Q:
        return Q((*self.steps, Step(kind, args)))

    def where(self, cond: Expr) -> Q:
        return self._then("where", cond)

    def join(self, other: Q, *on: tuple[str, str], how: str = "inner", also: Expr | None = None) -> Q:
        """how: inner, left, semi or anti."""
        return self._then("join", other, on, how, also)

    def agg(self, by: list[str], **aggs: Agg) -> Q:
        return self._then("agg", tuple(by), tuple(aggs.items()))

    def rollup(self, by: list[str], **aggs: Agg) -> Q:
        return self._then("rollup", tuple(by), tuple(aggs.items()))

    def cube(self, by: list[str], **aggs: Agg) -> Q:
        return self._then("cube", tuple(by), tuple(aggs.items()))

    def distinct(self, *names: str) -> Q:
        return self._then("agg", tuple(names), ())

    def union(self, other: Q) -> Q:
        return self._then("union", other)

    def top(self, n: int, *names: str) -> Q:
        """The first n rows by columns ('-name' descends)."""
        return self._then("top", n, names)

    def client(self, finish: Callable[[DataFrame], DataFrame]) -> Q:
        """What is left for the trusted side: any DataFrame function over the decrypted columns."""
        return self._then("client", finish)


# plain ------------------------------------------------------------------------------------------------------------


def plain(e: Expr) -> Column:
    """An expression over columns in plain."""
    match e:
        case Col(n):
            return F.col(n)
        case Lit(v):
            return F.lit(v)
        case Bin(op, a, b) | Cmp(op, a, b):
            return OPS[op](plain(a), plain(b))
        case Logic(op, a, b):
            return plain(a) & plain(b) if op == "and" else plain(a) | plain(b)
        case Not(a):
            return ~plain(a)
        case In(a, values):
            return plain(a).isin(*values)
        case HasWord(a, w):
            return F.array_contains(properties.words(plain(a)), w)
        case IsNull(a):
            return plain(a).isNull()
        case If(c, a):
            return F.when(plain(c), plain(a)).otherwise(F.lit(0))
    raise TypeError(e)


def plain_agg(a: Agg) -> Column:
    x = None if a.a is None else plain(a.a)
    match a.kind:
        case "sum":
            return F.sum(x.cast("bigint"))
        case "count":
            return F.count(F.lit(1) if x is None else x)
        case "min":
            return F.min(x)
        case "max":
            return F.max(x)
        case "distinct":
            return F.count_distinct(x)
        case "product":
            whole = F.aggregate(F.collect_list(x.cast("decimal(38,0)")), F.lit(1).cast("decimal(38,0)"), lambda p, v: (p * v).cast("decimal(38,0)"))
            return F.when(F.count(x) > 0, whole.cast("bigint"))
    raise TypeError(a.kind)


def run_plain(step: Step, d: DataFrame | None, run: Callable[[Q], DataFrame], scan: Callable[[str], DataFrame]) -> DataFrame:
    match step.kind, step.args:
        case "scan", (name, prefix):
            t = scan(name)
            return t.select(*(F.col(c).alias(prefix + c) for c in t.columns))
        case "where", (cond,):
            return d.where(plain(cond))
        case "join", (other, on, how, also):
            r = run(other)
            cond = reduce(lambda a, b: a & b, (d[x] == r[y] for x, y in on))
            if also is not None:
                cond = cond & plain(also)
            return d.join(r, cond, {"semi": "left_semi", "anti": "left_anti"}.get(how, how))
        case ("agg" | "rollup" | "cube") as kind, (by, aggs):
            group = {"agg": d.groupBy, "rollup": d.rollup, "cube": d.cube}[kind](*by)
            return group.agg(*(plain_agg(a).alias(n) for n, a in aggs)) if aggs else d.select(*by).distinct()
        case "union", (other,):
            return d.unionByName(run(other))
        case "top", (n, names):
            return d.orderBy(*(F.desc(x[1:]) if x[0] == "-" else F.asc(x) for x in names)).limit(n)
        case "client", (finish,):
            return finish(d)
    raise TypeError(step)


# cloud ------------------------------------------------------------------------------------------------------------


@dataclass(frozen=True)
class Info:
    """A logical column in the cloud: its physical columns by scheme, and where its ids are."""

    spec: Spec
    phys: dict[str, str]
    block: int = 0
    rid: str | None = None
    nullable: bool = True

    def has(self, scheme: str) -> bool:
        return scheme in self.phys


@dataclass(frozen=True)
class Term:
    """A part of a sum's expression: a column (None: public alone) times a public weight, where a condition holds (None: always)."""

    name: str | None
    key: str = "1"
    weight: Column | None = None
    active: Column | None = None
    public: tuple[str, ...] = ()  # columns of the weight and the condition

    def times(self, key: str, weight: Column, public: set[str]) -> Term:
        return replace(self, key=key if self.key == "1" else f"{self.key}*{key}", weight=weight if self.weight is None else self.weight * weight, public=(*self.public, *sorted(public)))

    def where(self, key: str, cond: Column) -> Term:
        return replace(self, key=f"{self.key}?{key}", active=cond if self.active is None else self.active & cond)

    def only(self, column: Column) -> Column:
        """The column where the condition holds, else zero."""
        return column if self.active is None else F.when(self.active, column).otherwise(F.lit(0).cast("bigint"))


@dataclass(frozen=True)
class Frame:
    df: DataFrame
    cols: dict[str, Info]
    joined: bool = False

    def info(self, name: str) -> Info:
        return self.cols[name]

    def choose(self, name: str, schemes: tuple[str, ...]) -> str:
        for s in schemes:
            if self.cols[name].has(s):
                return s
        raise Unsupported(f"{name}: {schemes}")


class Engine:
    """Runs queries. scheme: sym (MaskSum and MaskProd), asym (Paillier in their place) or switch (MaskSum for sums without factors, else Paillier)."""

    def __init__(self, spark: SparkSession, vault: Vault, plain_tables: Callable[[str], DataFrame], keep: Callable[[DataFrame, str], DataFrame], scheme: str = "sym", features: Features | None = None):
        self.spark, self.vault, self.tables, self.keep = spark, vault, plain_tables, keep
        self.scheme, self.features = scheme, features or Features()
        self.crossed: list[DataFrame] = []  # what went from the cloud to the trusted side in the last run
        self.plans: list[DataFrame] = []  # the plans that the cloud ran for it
        self.splits: list[str] = []

    def with_(self, **changes) -> Engine:
        return Engine(self.spark, self.vault, self.tables, self.keep, changes.get("scheme", self.scheme), changes.get("features", self.features))

    def plain(self, q: Q) -> DataFrame:
        return reduce(lambda d, s: run_plain(s, d, self.plain, self.tables), q.steps, None)

    def run(self, q: Q) -> DataFrame:
        self.crossed, self.plans, self.splits = [], [], []
        return self._run(q)

    def sent(self, df: DataFrame, name: str) -> DataFrame:
        """A cloud's plan, run and written."""
        self.plans.append(df)
        return self.keep(df, name)

    def _run(self, q: Q) -> DataFrame:
        at = self.walk(q)
        return at if isinstance(at, DataFrame) else self.rows(at, set(at.cols))

    def walk(self, q: Q) -> DataFrame | Frame:
        """The query as far as it goes in the cloud: a Frame; or a DataFrame in plain, if it had to cross."""
        at: DataFrame | Frame | None = None
        for k, step in enumerate(q.steps):
            if isinstance(at, DataFrame):
                at = run_plain(step, at, self._run, self.tables)
                continue
            try:
                at = self.cloud(step, at)
            except Unsupported as e:
                self.splits.append(f"{step.kind}: {e}")
                needed = self.needed(q.steps[k:], set(at.cols))
                at = run_plain(step, self.rows(at, needed), self._run, self.tables)
        return at

    def needed(self, steps: tuple[Step, ...], have: set[str]) -> set[str]:
        """Columns that the rest of the query may read: up to an aggregate those it names, else all."""
        names: set[str] = set()
        for s in steps:
            if s.kind in ("agg", "rollup", "cube"):
                by, aggs = s.args
                return have & (names | set(by) | set().union(*(ir.columns(a) for _, a in aggs)))
            if s.kind == "where":
                names |= ir.columns(s.args[0])
            elif s.kind == "join":
                names |= {x for x, _ in s.args[1]} | (ir.columns(s.args[3]) if s.args[3] is not None else set())
            else:
                break
        return have

    # steps ----------------------------------------------------------------------------------------------------

    def cloud(self, step: Step, at: Frame | None) -> DataFrame | Frame:
        match step.kind, step.args:
            case "scan", (name, prefix):
                return self.scan(name, prefix)
            case "where", (cond,):
                return replace(at, df=at.df.where(self.condition(cond, at)))
            case "join", (other, on, how, also):
                r = self.walk(other)
                if isinstance(r, DataFrame):
                    raise Unsupported("the other side is in plain")
                return self.join(at, r, on, how, also)
            case ("agg" | "rollup" | "cube") as kind, (by, aggs):
                return self.aggregate(at, kind, by, dict(aggs))
            case "union", (other,):
                raise Unsupported("union of ciphertexts of two columns")
            case "top", (n, names):
                order = []
                for x in names:
                    c = F.col(at.info(x.lstrip("-")).phys[at.choose(x.lstrip("-"), ORDER)])
                    order.append(c.desc() if x[0] == "-" else c.asc())
                return replace(at, df=at.df.orderBy(*order).limit(n))
            case "client", _:
                raise Unsupported("left for the client")
        raise TypeError(step)

    def scan(self, name: str, prefix: str) -> Frame:
        t = self.vault.tables[name]
        d = self.spark.read.parquet(t.path)
        rid = f"{prefix}{t.rid()}"
        cols, out = {}, [F.col(t.rid()).alias(rid)]
        for c, spec in t.specs.items():
            phys = {}
            for s in spec.schemes:
                if s in ("paillier", "elgamal") and self.scheme == "sym":
                    continue
                if self.scheme == "asym" and {"sum": "paillier", "prod": "elgamal"}.get(s) in spec.schemes:
                    continue
                phys[s] = f"{prefix}{t.anon[f'{c}/{s}']}"
                out.append(F.col(t.anon[f"{c}/{s}"]).alias(phys[s]))
            cols[prefix + c] = Info(spec, phys, self.vault.block(name, c), rid, c in t.nullable)
        return Frame(d.select(*out), cols)

    def public(self, e: Expr, at: Frame) -> bool:
        return all(n in at.cols and at.cols[n].has("public") for n in ir.columns(e))

    def public_column(self, e: Expr, at: Frame) -> Column:
        swap = {n: at.cols[n].phys["public"] for n in ir.columns(e)}
        return plain(_renamed(e, swap))

    def condition(self, e: Expr, at: Frame) -> Column:
        """Two passes: one gathers the constants, which are encrypted in a job of the trusted side, one builds the column."""
        wanted: list = []
        self._condition(e, at, lambda *x: wanted.append(x) or F.lit(None))
        made = iter(self.vault.literals(self.spark, wanted))
        return self._condition(e, at, lambda *x: F.lit(next(made)))

    def _condition(self, e: Expr, at: Frame, lit: Callable[[object, Spec, str], Column]) -> Column:
        go = lambda x: self._condition(x, at, lit)
        match e:
            case Logic(op, a, b):
                return go(a) & go(b) if op == "and" else go(a) | go(b)
            case Not(a):
                return ~go(a)
        if not isinstance(e, HasWord) and self.public(e, at):
            return self.public_column(e, at)
        match e:
            case IsNull(Col(n)):
                return F.col(next(iter(at.info(n).phys.values()))).isNull()
            case Cmp(op, Lit() as a, Col() as b):
                return go(Cmp(FLIP[op], b, a))
            case Cmp(op, Col(n), Lit(v)):
                s = at.choose(n, EQUALITY if op in ("=", "<>") else ORDER)
                return OPS[op](F.col(at.info(n).phys[s]), lit(v, at.info(n).spec, s))
            case Cmp(op, Col(a), Col(b)):
                for s in EQUALITY if op in ("=", "<>") else ORDER:
                    x, y = at.info(a), at.info(b)
                    if x.has(s) and y.has(s) and (s == "public" or x.spec.domain == y.spec.domain):
                        return OPS[op](F.col(x.phys[s]), F.col(y.phys[s]))
            case In(Col(n), values):
                s = at.choose(n, EQUALITY)
                return reduce(lambda p, q: p | q, (F.col(at.info(n).phys[s]) == lit(v, at.info(n).spec, s) for v in values))
            case HasWord(Col(n), w):
                return properties.matches(F.col(at.info(n).phys[at.choose(n, ("search",))]), lit(w, at.info(n).spec, "search"))
        raise Unsupported(type(e).__name__)

    def join(self, a: Frame, b: Frame, on, how: str, also: Expr | None) -> Frame:
        both = Frame(a.df, a.cols | b.cols)
        cond = [self._condition(Cmp("=", Col(x), Col(y)), both, None) for x, y in on]
        if also is not None:
            cond.append(self.condition(also, both))
        how = {"semi": "left_semi", "anti": "left_anti"}.get(how, how)
        d = a.df.join(b.df, reduce(lambda x, y: x & y, cond), how)
        if how.startswith("left_"):
            return Frame(d, a.cols, True)
        cols = a.cols | {n: replace(i, nullable=True) if how == "left" else i for n, i in b.cols.items()}
        return Frame(d, cols, True)

    # aggregates -------------------------------------------------------------------------------------------------

    def linear(self, e: Expr, at: Frame, by: Term = Term(None)) -> list[Term]:
        """The fused form of a sum's expression: terms, each an encrypted column or a public one times public weights."""
        if self.public(e, at):
            return [by.times(ir.text(e), self.public_column(e, at).cast("bigint"), ir.columns(e))]
        match e:
            case Col(n):
                if not (at.info(n).has("sum") or at.info(n).has("paillier")):
                    raise Unsupported(f"sum of {n}")
                return [replace(by, name=n)]
            case Bin("*", a, b):
                if self.public(a, at):
                    a, b = b, a
                if not self.public(b, at):
                    raise Unsupported("product of two encrypted columns inside a sum")
                return self.linear(a, at, by.times(ir.text(b), self.public_column(b, at).cast("bigint"), ir.columns(b)))
            case Bin("+" | "-" as op, a, b):
                return self.linear(a, at, by) + self.linear(b, at, by if op == "+" else by.times("-1", F.lit(-1).cast("bigint"), set()))
            case If(c, a):
                return self.linear(a, at, by.where(ir.text(c), F.coalesce(self.condition(c, at), F.lit(False))))
        raise Unsupported(type(e).__name__)

    def present(self, terms: list[Term], at: Frame, scheme: str) -> tuple[str, Column | None]:
        """Whether a row counts: its value isn't null in any term that holds. With a name; nothing if no column has nulls."""
        names, conds = [], []
        for t in terms:
            cols = ([t.name] if t.name else []) + [n for n in t.public if at.info(n).nullable]
            own = [F.col(at.info(n).phys[scheme if n == t.name else "public"]).isNotNull() for n in cols if at.info(n).nullable]
            if own:
                known = reduce(lambda x, y: x & y, own)
                conds.append(known if t.active is None else known | ~t.active)
                names.append(f"{t.key}/{','.join(cols)}" if t.active is not None else ",".join(cols))
        return "&".join(sorted(set(names))), reduce(lambda x, y: x & y, conds) if conds else None

    def factors(self, e: Expr, at: Frame) -> list[Term]:
        """The fused form of a product's expression: columns, and public factors (they multiply, so they stay in the product's scheme)."""
        if self.public(e, at):
            return [Term(None).times(ir.text(e), self.public_column(e, at).cast("bigint"), ir.columns(e))]
        match e:
            case Col(n) if at.info(n).has("prod") or at.info(n).has("elgamal"):
                return [Term(n)]
            case Bin("*", a, b):
                return self.factors(a, at) + self.factors(b, at)
        raise Unsupported("product")

    def aggregate(self, at: Frame, kind: str, by: tuple[str, ...], aggs: dict[str, Agg]) -> DataFrame | Frame:
        keys = {n: at.choose(n, EQUALITY) for n in by}
        phys = {n: at.info(n).phys[s] for n, s in keys.items()}
        d = at.df
        fused = lambda e: rules.rewritten(e) if self.features.rewrite else e
        plan = {n: (self.linear(fused(a.a), at) if a.kind == "sum" else self.factors(a.a, at) if a.kind == "product" else None) for n, a in aggs.items()}
        out, cols = [], {n: replace(at.info(n), phys={keys[n]: phys[n]}) for n in by}
        for n, a in aggs.items():
            if a.kind == "count":
                x = F.lit(1) if a.a is None else F.col(next(iter(at.info(a.a.name).phys.values())))
                out.append(F.count(x).alias(n))
                cols[n] = Info(Spec(("public",)), {"public": n})
            elif a.kind == "distinct":
                out.append(F.count_distinct(F.col(at.info(a.a.name).phys[at.choose(a.a.name, EQUALITY)])).alias(n))
                cols[n] = Info(Spec(("public",)), {"public": n})
            elif a.kind in ("min", "max"):
                s = at.choose(a.a.name, ORDER)
                out.append((F.min if a.kind == "min" else F.max)(F.col(at.info(a.a.name).phys[s])).alias(n))
                cols[n] = replace(at.info(a.a.name), phys={s: n})
        group = list(phys.values())
        if kind != "agg":  # grouping sets: rows are repeated for each set, ids with them
            d, group = _expanded(d, group, kind)
        if not any(plan.values()):
            if not out:
                return Frame(d.select(*group).distinct(), cols)
            grouped = d.groupBy(*group).agg(*out)
            return Frame(grouped, cols)
        return self.cross(replace(at, df=d), group, keys, by, aggs, plan, out, cols)

    def cross(self, at: Frame, group, keys, by, aggs, plan, out, cols) -> DataFrame:
        """Sums and products: the cloud's values and net ids, written, and their decryption."""
        d, columns = at.df, []
        asym: dict[str, list] = {}
        sides: dict[str, dict[str, Column]] = {}  # ids: by rid column, the weights
        names: dict[tuple, str] = {}

        def weight_name(rid: str, key: str, column: Column) -> str:
            if (rid, key) not in names:
                names[rid, key] = f"w{len(names)}"
            sides.setdefault(rid, {})[names[rid, key]] = column
            return names[rid, key]

        products: dict[str, Column] = {}
        elgamals: dict[str, list[Column]] = {}
        masks: dict[str, list[tuple[str, str, int]]] = {}
        for n, a in aggs.items():
            if a.kind == "sum":
                terms = plan[n]
                own = [t for t in terms if t.name]
                hom = self.scheme == "asym" or self.scheme == "switch" and any(t.key != "1" for t in own)
                ok_key, ok = self.present(terms, at, "paillier" if hom else "sum")
                counted = lambda x, ok=ok: x if ok is None else F.when(ok, x)
                public = [t.only(t.weight) for t in terms if not t.name]
                if hom and not public and any(t.active is not None for t in own):
                    public = [F.lit(0).cast("bigint")]  # rows count though no term of theirs holds
                if public:
                    columns.append(F.sum(counted(reduce(lambda x, y: x + y, public))).alias(f"{n}_k"))
                if hom and own:
                    asym[n] = [(t, ok) for t in own]
                    continue
                value = None
                for t in own:
                    info = at.info(t.name)
                    v = F.col(info.phys["sum"])
                    v = t.only(v if t.weight is None else mul64(v, t.weight))
                    value = v if value is None else add64(value, v)
                    w = t.only(F.lit(1).cast("bigint") if t.weight is None else t.weight)
                    if ok is not None:
                        w = F.when(ok, w).otherwise(F.lit(0).cast("bigint"))
                    masks.setdefault(n, []).append((info.rid, weight_name(info.rid, f"{t.key} {ok_key}", w), info.block))
                if value is not None:
                    columns.append(sum64(counted(value)).alias(f"{n}_v"))
            elif a.kind == "product":
                if self.scheme == "asym":
                    if any(not t.name for t in plan[n]):
                        raise Unsupported("public factors of an asymmetric product")
                    _, ok = self.present(plan[n], at, "elgamal")
                    elgamals[n] = [F.struct(*(F.when(ok, c).alias(x) if ok is not None else c.alias(x) for x, c in (("a", F.col(at.info(t.name).phys["elgamal"])["a"]), ("b", F.col(at.info(t.name).phys["elgamal"])["b"])))) for t in plan[n]]
                    continue
                ok_key, ok = self.present(plan[n], at, "prod")
                times = [(t.name, 1) for t in plan[n] if t.name]
                if self.features.rewrite:  # equal factors become a power
                    times = list(Counter(c for c, _ in times).items())
                parts = [F.pmod(t.weight, F.lit(P)) for t in plan[n] if not t.name]
                for c, k in times:
                    info = at.info(c)
                    parts.append(powmod(F.col(info.phys["prod"]), k))
                    w = F.lit(k).cast("bigint") if ok is None else F.when(ok, F.lit(k)).otherwise(F.lit(0)).cast("bigint")
                    masks.setdefault(n, []).append((info.rid, weight_name(info.rid, f"{k} {ok_key}", w), info.block))
                products[n] = reduce(mulmod, parts)
        if at.joined and len(sides) + bool(products) + bool(asym) + bool(elgamals):  # a join runs once: its rows are written, in the columns that are read below
            read = set().union(*(ir.columns(a) for a in aggs.values()))
            used = {p for n in read for p in at.info(n).phys.values()} | {r for n in read if (r := at.info(n).rid)} | set(group)
            d = self.sent(d.select(*sorted(used)), "joined")
        jobs = {"values": d.groupBy(*group).agg(*(columns + out or [F.count(F.lit(1)).alias("veil_n")]))}
        jobs |= {f"ids{k}": A.edges(d, group, rid, ws, self.features) for k, (rid, ws) in enumerate(sides.items())}
        if products:
            made = d.select(*group, *(x.alias(f"{n}_v") for n, x in products.items()))
            jobs["products"] = A.product_values(made, group, [f"{n}_v" for n in products])
        if asym:
            jobs["paillier"] = self.asym_values(d, at, group, asym)
        if elgamals:
            flat = {f"{n}_e{k}": c for n, cs in elgamals.items() for k, c in enumerate(cs)}
            jobs["elgamal"] = elgamal.total(d.select(*group, *(c.alias(x) for x, c in flat.items())), group, list(flat), self.vault.elgamal)
        with ThreadPoolExecutor(len(jobs)) as pool:  # none of them needs another's result
            written = dict(zip(jobs, pool.map(lambda j: self.sent(j[1], j[0]), jobs.items()), strict=True))
        self.crossed += written.values()
        values, parts = written["values"], [written[f"ids{k}"] for k in range(len(sides))]
        if products:
            values = _meet(values, written["products"], group)
        if elgamals:
            values = _meet(values, written["elgamal"], group)
        if asym:
            values = _meet(values, self.asym_sums(written["paillier"], group, asym), group)
        # trusted side
        key = self.vault.key("sum")
        for (rid, _), part in zip(sides.items(), parts, strict=True):
            ask = []
            for n, a in aggs.items():
                for k, (r, w, block) in enumerate(masks.get(n, ())):
                    if r != rid:
                        continue
                    identifier = F.col("id") + F.lit(block)
                    if a.kind == "sum":
                        ask.append(sum64(mul64(prf(identifier, key), F.col(w))).alias(f"{n}_m{k}"))
                    else:
                        e = F.pmod(maskprod.prf_exponent(identifier, self.vault.key("prod")).cast("decimal(19,0)") * F.pmod(-F.col(w), F.lit(maskprod.Q)).cast("decimal(19,0)"), F.lit(maskprod.Q).cast("decimal(19,0)"))
                        ask.append(F.pmod(F.sum(e.cast("decimal(28,0)")), F.lit(maskprod.Q)).cast("bigint").alias(f"{n}_m{k}"))
            if ask:
                values = _meet(values, part.groupBy(*group).agg(*ask), group)
        final = []
        for n in by:
            info = at.info(n)
            final.append(self.vault.plain(F.col(info.phys[keys[n]]), info.spec, keys[n]).alias(n))
        for n, a in aggs.items():
            mine = [F.coalesce(f"{n}_m{k}", F.lit(0).cast("bigint")) for k in range(len(masks.get(n, ())))]
            if a.kind == "sum":
                total = F.col(f"{n}_p").cast("bigint") if n in asym else reduce(sub64, mine, F.col(f"{n}_v")) if mine else None
                if n in asym and f"{n}_k" in values.columns:
                    total = F.coalesce(total, F.lit(0).cast("bigint"))
                if f"{n}_k" in values.columns:
                    k = F.col(f"{n}_k").cast("bigint")
                    total = k if total is None else add64(total, k)
                final.append(total.alias(n))
            elif n in elgamals:  # factors are decrypted one by one: products of their plaintexts stay below the key's prime
                dec = elgamal.decrypt_udf(self.vault.elgamal)
                final.append(reduce(lambda x, y: x * y, (dec(f"{n}_e{k}") for k in range(len(elgamals[n])))).alias(n))
            elif a.kind == "product":
                e = F.pmod(reduce(lambda x, y: x + y, (m.cast("decimal(28,0)") for m in mine)), F.lit(maskprod.Q)).cast("bigint")
                final.append(maskprod.signed(mulmod(F.col(f"{n}_v"), generator_power(e))).alias(n))
            elif cols[n].has("ord"):
                final.append(self.vault.plain(F.col(n), cols[n].spec, "ord").alias(n))
            else:
                final.append(F.col(n))
        return values.select(*final)

    def asym_values(self, d: DataFrame, at: Frame, group: list[str], asym: dict[str, list]) -> DataFrame:
        public = self.vault.paillier.public
        scaled, columns = paillier.scale_udf(public), {}
        for n, terms in asym.items():
            for k, (t, ok) in enumerate(terms):
                x = F.col(at.info(t.name).phys["paillier"])
                x = x if t.weight is None else scaled(x, t.weight.cast("bigint"))
                known = [c for c in (ok, t.active) if c is not None]
                columns[f"{n}_t{k}"] = F.when(reduce(lambda a, b: a & b, known), x) if known else x
        d = d.select(*group, *(c.alias(n) for n, c in columns.items()))
        return paillier.total(d, group, list(columns), public)

    def asym_sums(self, sums: DataFrame, group: list[str], asym: dict[str, list]) -> DataFrame:
        dec = paillier.decrypt_udf(self.vault.paillier)
        part = lambda c: F.coalesce(dec(F.col(c)), F.lit(0).cast("bigint"))
        known = lambda n, terms: reduce(lambda x, y: x | y, (F.col(f"{n}_t{k}").isNotNull() for k in range(len(terms))))
        out = [F.when(known(n, terms), reduce(lambda x, y: x + y, (part(f"{n}_t{k}") for k in range(len(terms))))).alias(f"{n}_p") for n, terms in asym.items()]
        return sums.select(*group, *out)

    def cheapest(self, info: Info) -> tuple[str, ...]:
        """Schemes by what a decryption costs: two masks for a sum, a bit of the code at a time for an order."""
        rank = {"public": 0, "det": 1, "sum": 3, "prod": 12, "ord": 1 + info.spec.bits, "paillier": 10_000}
        return tuple(sorted(rank, key=rank.get))

    def rows(self, at: Frame, names: set[str]) -> DataFrame:
        """Rows cross: written as they are, decrypted on the trusted side by each column's cheapest scheme."""
        pick = {n: at.choose(n, self.cheapest(at.cols[n])) for n in at.cols if n in names and set(at.cols[n].phys) - {"search"}}
        need = {at.cols[n].phys[s] for n, s in pick.items()} | {at.cols[n].rid for n, s in pick.items() if s in ("sum", "prod")}
        sent = self.sent(at.df.select(*sorted(need)), "rows")
        self.crossed.append(sent)
        return sent.select(*(self.vault.plain(F.col(at.cols[n].phys[s]), at.cols[n].spec, s, F.col(at.cols[n].rid) + F.lit(at.cols[n].block) if s in ("sum", "prod") else None).alias(n) for n, s in pick.items()))


def _renamed(e: Expr, swap: dict[str, str]) -> Expr:
    match e:
        case Col(n):
            return Col(swap[n])
        case Lit():
            return e
    fields = {k: _renamed(v, swap) if isinstance(v, Expr) else v for k, v in vars(e).items()}
    return type(e)(**fields)


def _meet(a: DataFrame, b: DataFrame, keys: list[str]) -> DataFrame:
    """Left join on keys that may be null; of global aggregates, which have one row each, side by side."""
    if not keys:
        return a.withColumn("veil_j", F.lit(1)).join(b.withColumn("veil_j", F.lit(1)), "veil_j", "left").drop("veil_j")
    b = b.select(*(F.col(k).alias(f"veil_{i}") for i, k in enumerate(keys)), *(c for c in b.columns if c not in keys))
    cond = reduce(lambda x, y: x & y, (a[k].eqNullSafe(b[f"veil_{i}"]) for i, k in enumerate(keys)))
    return a.join(b, cond, "left").drop(*(f"veil_{i}" for i in range(len(keys))))


def _expanded(d: DataFrame, group: list[str], kind: str) -> tuple[DataFrame, list[str]]:
    """A row for each grouping set, the keys outside of it null, and the set's number as a key."""
    n = len(group)
    sets = [set(group[:k]) for k in range(n, -1, -1)] if kind == "rollup" else [{g for i, g in enumerate(group) if m >> i & 1} for m in range((1 << n) - 1, -1, -1)]
    d = d.withColumn("veil_set", F.explode(F.array(*(F.lit(i) for i in range(len(sets))))))
    for g in group:
        inside = [i for i, s in enumerate(sets) if g in s]
        d = d.withColumn(g, F.when(F.col("veil_set").isin(*inside), F.col(g)))
    return d, [*group, "veil_set"]
