"""Topological queries: a small algebra over images, its normal form, planning and execution."""

from __future__ import annotations

import itertools
import re
from collections.abc import Callable
from dataclasses import dataclass, replace
from functools import cached_property

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from contour.functions import geometry as g
from contour.operators import envelope
from contour.operators.envelope import Query
from contour.plans.stats import Selectivity, significant
from contour.scratch import Scratch

RELATIONS = ("contain", "overlap", "disjoint", "tangent")


class Node:
    def __and__(self, other: Node) -> Node:
        return And(self, other)

    def __or__(self, other: Node) -> Node:
        return Or(self, other)

    def __invert__(self) -> Node:
        return Not(self)


@dataclass(frozen=True)
class Similar(Node):
    q: str


@dataclass(frozen=True)
class Related(Node):
    relation: str
    q1: str
    q2: str
    theta: float | None = None
    tol: float = 1e-6


@dataclass(frozen=True)
class And(Node):
    a: Node
    b: Node


@dataclass(frozen=True)
class Or(Node):
    a: Node
    b: Node


@dataclass(frozen=True)
class Not(Node):
    a: Node


def contain(q1: str, q2: str, theta: float | None = None, tol: float = 1e-6) -> Related:
    return Related("contain", q1, q2, theta, tol)


def overlap(q1: str, q2: str, theta: float | None = None, tol: float = 1e-6) -> Related:
    return Related("overlap", q1, q2, theta, tol)


def disjoint(q1: str, q2: str, theta: float | None = None, tol: float = 1e-6) -> Related:
    return Related("disjoint", q1, q2, theta, tol)


TOKEN = re.compile(r"\s*([()&|~,]|[^\s()&|~,]+)")


def parse(text: str) -> Node:
    """A tree from text such as ``similar(a) & ~overlap(b, c, any)``; ~ binds closest, then &, then |."""
    tokens = TOKEN.findall(text)
    at = 0

    def peek() -> str:
        return tokens[at] if at < len(tokens) else ""

    def take(want: str | None = None) -> str:
        nonlocal at
        t = peek()
        if not t or (want and t != want):
            raise ValueError(f"expected {want or 'more'} at item {at} of {text!r}")
        at += 1
        return t

    def chain(sub, sign: str, kind) -> Node:
        out = sub()
        while peek() == sign:
            take()
            out = kind(out, sub())
        return out

    def atom() -> Node:
        if peek() == "~":
            take()
            return Not(atom())
        if peek() == "(":
            take()
            out = either()
            take(")")
            return out
        name = take().lower()
        take("(")
        args = [take()]
        while peek() == ",":
            take()
            args.append(take())
        take(")")
        if name == "similar" and len(args) == 1:
            return Similar(args[0])
        if name in RELATIONS and len(args) in (2, 3, 4):
            theta = None if len(args) < 3 or args[2] == "any" else float(args[2])
            return Related(name, args[0], args[1], theta, float(args[3]) if len(args) == 4 else 1e-6)
        raise ValueError(f"no such operator: {name}/{len(args)}")

    def both() -> Node:
        return chain(atom, "&", And)

    def either() -> Node:
        return chain(both, "|", Or)

    out = either()
    if peek():
        raise ValueError(f"left over at item {at} of {text!r}")
    return out


Literal = tuple[Node, bool]  # an operator and whether it is complemented


def to_dnf(tree: Node, max_terms: int = 256) -> list[frozenset[Literal]]:
    """The tree as a union of intersections of literals, without contradictions or absorbed terms."""
    def terms(node: Node, negated: bool) -> set[frozenset[Literal]]:
        if isinstance(node, Not):
            return terms(node.a, not negated)
        if isinstance(node, And | Or):
            left, right = terms(node.a, negated), terms(node.b, negated)
            if isinstance(node, Or) != negated:
                out = left | right
            else:
                out = {x | y for x, y in itertools.product(left, right)}
            out = {t for t in out if not any((n, not neg) in t for n, neg in t)}
            if len(out) > max_terms:
                raise ValueError(f"over {max_terms} terms")
            return out
        return {frozenset([(node, negated)])}

    found = terms(tree, False)
    kept = {t for t in found if not any(o < t for o in found)}
    return sorted(kept, key=lambda t: sorted(map(repr, t)))


def holds(tree: Node, truth: dict[Node, bool]) -> bool:
    if isinstance(tree, Not):
        return not holds(tree.a, truth)
    if isinstance(tree, And):
        return holds(tree.a, truth) and holds(tree.b, truth)
    if isinstance(tree, Or):
        return holds(tree.a, truth) or holds(tree.b, truth)
    return truth[tree]


def literals(tree: Node) -> set[Node]:
    if isinstance(tree, Not):
        return literals(tree.a)
    if isinstance(tree, And | Or):
        return literals(tree.a) | literals(tree.b)
    return {tree}


class Engine:
    """Runs topological queries over a base, its relations and the image set.

    base: normalised copies; relations: image_id, src, dst, label, angle; images: image_id.
    queries: the named query shapes; tau: what counts as similar.  A similar set is searched once, by one ring of the base's
    index, written, and its size told to the selectivity state, so each query plans better than the last.
    base, relations and index may be functions, called when they are first needed.  shapes and alpha: what base is made of, if
    known; all sets are then searched by one pass over the shapes.
    """

    def __init__(
        self, base: DataFrame | Callable[[], DataFrame], relations: DataFrame | Callable[[], DataFrame], images: DataFrame, queries: dict[str, Query], tau: float,
        state: Selectivity | None = None, index: envelope.Index | Callable[[], envelope.Index] | None = None, beta: float = 0.2, shapes: DataFrame | None = None, alpha: float = 0.1,
    ):
        self._base, self._relations, self._index = base, relations, index
        self.images, self.queries, self.tau, self.beta, self.shapes, self.alpha = images, queries, tau, beta, shapes, alpha
        self.state = state or Selectivity(db_size=0)
        self.scratch = Scratch(images.sparkSession, "algebra")
        self.cache: dict[str, DataFrame] = {}
        self.sizes: dict[str, int] = {}
        self.chosen: list[tuple[str, str]] = []
        self._degree: float | None = None
        self._shapes = 1

    @cached_property
    def base(self) -> DataFrame:
        return self._base() if callable(self._base) else self._base

    @cached_property
    def relations(self) -> DataFrame:
        return self._relations() if callable(self._relations) else self._relations

    @cached_property
    def index(self) -> envelope.Index:
        return self._index() if callable(self._index) else self._index or envelope.build_index(self.base)

    # -- estimates
    def estimate(self, node: Node, negated: bool = False) -> float:
        size = min(self.state.estimate(significant(self.queries[q])) for q in ([node.q] if isinstance(node, Similar) else [node.q1, node.q2]))
        return self.state.db_size - size if negated else size

    def order(self, term: frozenset[Literal]) -> list[Literal]:
        return sorted(term, key=lambda x: (self.estimate(*x), repr(x)))

    def degree(self) -> float:
        """Relations a shape, counted once."""
        if self._degree is None:
            self._shapes = max(self.base.where("copy_id = 0").count(), 1)
            self._degree = self.relations.count() / self._shapes
        return self._degree

    def smaller_first(self, node: Related) -> tuple[str, str]:
        """The two query names, the one with the smaller estimate (or known size) first."""
        size = lambda q: self.sizes.get(q, self.estimate(Similar(q)))
        return (node.q1, node.q2) if size(node.q1) <= size(node.q2) else (node.q2, node.q1)

    def costs(self, node: Related) -> dict[str, float]:
        """Vertices that each way would look at beside the smaller side's search: probe scores the copies of the neighbours
        of the smaller set, both searches the other query's ring, which the index's cell counts bound, or nothing if its set is known."""
        small, other = self.smaller_first(node)
        size, _ = self.sizes.get(small, self.estimate(Similar(small))), self.degree()
        first = 0.0 if small in self.cache else float(self.index.near(self.queries[small], self.tau / self.beta))
        probe = min(size * self.degree(), self._shapes) * self.index.n / self._shapes
        both = 0.0 if other in self.cache else float(self.index.near(self.queries[other], self.tau / self.beta))
        return {"probe": first + probe, "both": first + both}

    def choose(self, node: Related) -> str:
        """The cheaper way.  Once both sets are known, both looks at nothing, and no relation is counted to know that probe would."""
        if node.q1 in self.cache and node.q2 in self.cache and min(self.sizes[node.q1], self.sizes[node.q2]):
            return "both"
        c = self.costs(node)
        return "probe" if c["probe"] <= c["both"] else "both"

    # -- operators
    def shapes_like(self, q: str, within: DataFrame | None = None) -> DataFrame:
        """image_id, shape_id of the shapes similar to a named query, in the images of within if given."""
        if q not in self.cache:
            found = envelope.shape_similar_by_band(self.base, [replace(self.queries[q], query_id=0)], self.tau, self.beta, self.index)
            found = self.scratch.save(found.select("image_id", "shape_id"))
            self._keep(q, found, found.count())
        found = self.cache[q]
        return found if within is None else found.join(within, "image_id", "left_semi")

    def _keep(self, q: str, found: DataFrame, size: int) -> None:
        self.cache[q], self.sizes[q] = found, size
        self.state.update(significant(self.queries[q]), size)

    def edges(self, node: Related) -> DataFrame:
        rows = self.relations.where(F.col("label") == node.relation)
        return rows.where(g.angle_is(F.col("angle"), node.theta, node.tol)) if node.theta is not None else rows

    def run_literal(self, node: Node, within: DataFrame | None = None, plan: str = "auto") -> DataFrame:
        """image_id of the images that satisfy an operator."""
        if isinstance(node, Similar):
            return self.shapes_like(node.q, within).select("image_id").distinct()
        if node.relation == "disjoint":
            return self._disjoint(node, self.shapes_like(node.q1, within), self.shapes_like(node.q2, within))
        es = self.edges(node) if within is None else self.edges(node).join(within, "image_id", "left_semi")
        plan = self.choose(node) if plan == "auto" else plan
        self.chosen.append((repr(node), plan))
        if plan == "probe":
            walked, far, q = self.walk(node, es)
            ends = walked.select(F.col(far).alias("f_id")).distinct()
            base = self.base.join(ends, F.col("shape_id") == F.col("f_id"), "left_semi")
            ok = envelope.shape_similar(base, [replace(self.queries[q], query_id=0)], self.tau).select(F.col("shape_id").alias("o_id"))
            return walked.join(ok, F.col(far) == F.col("o_id"), "left_semi").select("image_id").distinct()
        one, two = self.shapes_like(node.q1, within), self.shapes_like(node.q2, within)
        both = one.select("image_id").intersect(two.select("image_id"))
        live = es.join(both, "image_id", "left_semi")
        return (
            live.join(one.select(F.col("shape_id").alias("a_id")), F.col("src") == F.col("a_id"), "left_semi")
            .join(two.select(F.col("shape_id").alias("b_id")), F.col("dst") == F.col("b_id"), "left_semi")
            .select("image_id").distinct()
        )

    def walk(self, node: Related, es: DataFrame) -> tuple[DataFrame, str, str]:
        """(edges at the smaller set, the column of their far end, the query the far ends are to resemble)."""
        small, other = self.smaller_first(node)
        end, far = ("src", "dst") if small == node.q1 else ("dst", "src")
        return es.join(self.shapes_like(small).select(F.col("shape_id").alias("s_id")), F.col(end) == F.col("s_id"), "left_semi"), far, other

    def measured(self, node: Related) -> list[tuple[str, int, int, bool]]:
        """(plan, vertices searched or scored, edges walked, chosen) of each way and of the naive one, counted on the data."""
        picked, es = self.choose(node), self.edges(node)
        near = {q: self.index.near(self.queries[q], self.tau / self.beta) for q in (node.q1, node.q2)}
        small, _ = self.smaller_first(node)
        walked, far, _ = self.walk(node, es)
        ends = walked.select(F.col(far).alias("f_id")).distinct()
        scored = self.base.join(ends, F.col("shape_id") == F.col("f_id"), "left_semi").agg(F.coalesce(F.sum("n_vertices"), F.lit(0))).first()[0]
        one, two = self.shapes_like(node.q1), self.shapes_like(node.q2)
        live = es.join(one.select("image_id").intersect(two.select("image_id")), "image_id", "left_semi").count()
        rows = [("probe", near[small] + int(scored), walked.count()), ("both", sum(near.values()), live), ("naive", 2 * self.index.n, self.relations.count())]
        return [(*r, r[0] == picked) for r in rows]

    def _disjoint(self, node: Related, one: DataFrame, two: DataFrame) -> DataFrame:
        pairs = one.select("image_id", F.col("shape_id").alias("a_id")).join(two.select("image_id", F.col("shape_id").alias("b_id")), "image_id").where("a_id <> b_id")
        linked = self.relations.select(F.col("src").alias("x"), F.col("dst").alias("y"))
        linked = linked.unionByName(linked.select(F.col("y").alias("x"), F.col("x").alias("y")))
        free = pairs.join(linked, (F.col("a_id") == F.col("x")) & (F.col("b_id") == F.col("y")), "left_anti")
        if node.theta is not None:
            inv = self.base.where("copy_id = 0").select("shape_id", "inv")
            free = free.join(inv.select(F.col("shape_id").alias("i1"), F.col("inv").alias("inv1")), F.col("a_id") == F.col("i1")).join(inv.select(F.col("shape_id").alias("i2"), F.col("inv").alias("inv2")), F.col("b_id") == F.col("i2"))
            free = free.where(g.angle_is(g.signed_angle(F.col("inv1"), F.col("inv2")), node.theta, node.tol))
        return free.select("image_id").distinct()

    def run_term(self, term: frozenset[Literal], plan: str = "auto", ordering: str = "cheapest") -> DataFrame:
        """One intersection: cheapest operator first, the others only on the images that are left."""
        todo = self.order(term)
        if ordering == "worst":
            todo = todo[::-1]
        alive: DataFrame | None = None
        for node, negated in todo:
            hit = self.run_literal(node, alive, plan)
            source = self.images.select("image_id") if alive is None else alive
            alive = source.join(hit, "image_id", "left_anti" if negated else "left_semi")
        return alive

    def run(self, tree: Node | str, plan: str = "auto", ordering: str = "cheapest") -> DataFrame:
        """image_id of the images that satisfy a query."""
        tree = parse(tree) if isinstance(tree, str) else tree
        if ordering == "naive":
            return self.naive(tree)
        try:
            terms = to_dnf(tree)
        except ValueError:
            return self.naive(tree)
        out = None
        for t in terms:
            one = self.run_term(t, plan, ordering)
            out = one if out is None else out.union(one)
        return out.distinct() if out is not None else self.images.select("image_id").limit(0)

    def naive(self, tree: Node) -> DataFrame:
        """Bottom-up evaluation as the tree stands, without order or restriction."""
        every = self.images.select("image_id").distinct()
        if isinstance(tree, Not):
            return every.join(self.naive(tree.a), "image_id", "left_anti")
        if isinstance(tree, And):
            return self.naive(tree.a).join(self.naive(tree.b), "image_id", "left_semi")
        if isinstance(tree, Or):
            return self.naive(tree.a).union(self.naive(tree.b)).distinct()
        return every.join(self.run_literal(tree, None, "both"), "image_id", "left_semi")

    def learn(self) -> None:
        """Search every named query's set not yet known, all in one pass, which adapts the constant."""
        todo = [q for q in self.queries if q not in self.cache]
        if not todo:
            return
        asked = [replace(self.queries[q], query_id=i) for i, q in enumerate(todo)]
        if self.shapes is not None:
            found = envelope.shape_similar_of(self.shapes, asked, self.tau, self.alpha)
        else:
            found = envelope.shape_similar_by_rows(self.base, asked, self.tau, self.beta)
        sets = self.scratch.save(found.select("query_id", "image_id", "shape_id"))
        sizes = {r["query_id"]: r["count"] for r in sets.groupBy("query_id").count().collect()}  # a row a query
        for i, q in enumerate(todo):
            self._keep(q, sets.where(F.col("query_id") == i).select("image_id", "shape_id"), sizes.get(i, 0))

    def explain(self, tree: Node | str) -> list[tuple[int, int, str, bool, str, float, int | None]]:
        """(term, step, operator, complemented, plan, estimate, size if known) in the order they would run."""
        tree = parse(tree) if isinstance(tree, str) else tree
        out = []
        for i, t in enumerate(to_dnf(tree)):
            for k, (n, neg) in enumerate(self.order(t)):
                names = [n.q] if isinstance(n, Similar) else [n.q1, n.q2]
                plan = "ring" if isinstance(n, Similar) else "both" if n.relation == "disjoint" else self.choose(n)
                known = [self.sizes[q] for q in names if q in self.sizes]
                out.append((i, k, repr(n), neg, plan, self.estimate(n, neg), min(known) if len(known) == len(names) else None))
        return out

    def to_sql(self, tree: Node | str) -> str:
        """The query as SQL over views similar (query, image_id, shape_id), relations (image_id, src, dst, label, angle) and images (image_id)."""
        tree = parse(tree) if isinstance(tree, str) else tree
        if isinstance(tree, Not):
            return f"(SELECT image_id FROM images EXCEPT {self.to_sql(tree.a)})"
        if isinstance(tree, And | Or):
            return f"({self.to_sql(tree.a)} {'INTERSECT' if isinstance(tree, And) else 'UNION'} {self.to_sql(tree.b)})"
        if isinstance(tree, Similar):
            return f"(SELECT DISTINCT image_id FROM similar WHERE query = '{tree.q}')"
        angle = "" if tree.theta is None else f" AND abs(pmod(r.angle - {tree.theta!r} + pi(), 2 * pi()) - pi()) <= {tree.tol!r}"
        sides = f"similar a JOIN similar b ON a.image_id = b.image_id AND a.shape_id <> b.shape_id AND a.query = '{tree.q1}' AND b.query = '{tree.q2}'"
        if tree.relation == "disjoint":
            if tree.theta is not None:
                raise ValueError("disjoint at an angle has no SQL form over these views")
            return f"(SELECT DISTINCT a.image_id FROM {sides} LEFT ANTI JOIN relations r ON (r.src = a.shape_id AND r.dst = b.shape_id) OR (r.src = b.shape_id AND r.dst = a.shape_id))"
        return f"(SELECT DISTINCT a.image_id FROM {sides} JOIN relations r ON r.src = a.shape_id AND r.dst = b.shape_id AND r.label = '{tree.relation}'{angle})"

    def run_sql(self, tree: Node | str) -> DataFrame:
        """image_id by the SQL form, over the written similar sets."""
        spark = self.base.sparkSession
        tree = parse(tree) if isinstance(tree, str) else tree
        names = sorted({q for n in literals(tree) for q in ([n.q] if isinstance(n, Similar) else [n.q1, n.q2])})
        sets = None
        for q in names:
            one = self.shapes_like(q).withColumn("query", F.lit(q))
            sets = one if sets is None else sets.unionByName(one)
        return spark.sql(f"SELECT image_id FROM {self.to_sql(tree)}".replace("similar ", "{similar} ").replace("relations ", "{relations} ").replace("FROM images ", "FROM {images} "), similar=sets, relations=self.relations, images=self.images)
