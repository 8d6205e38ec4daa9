"""From trees to a ranked view: conjunctive plans, column alignment, outer union, persistence."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from attrloom.functions.text import tokens
from attrloom.plans.graph import SearchGraph
from attrloom.plans.trees import QueryTree, kbest, nodes_of

Loader = Callable[[str], DataFrame]


@dataclass(frozen=True)
class ConjunctivePlan:
    """``select`` names attributes; ``joins`` are equalities, ``selections`` keywords that an attribute must hold."""

    query_id: str
    cost: float
    atoms: tuple[str, ...]
    joins: tuple[tuple[str, str], ...]
    selections: tuple[tuple[str, str], ...]
    select: tuple[str, ...]
    edges: tuple[str, ...] = ()


def to_plan(t: QueryTree, g: SearchGraph, query_id: str, display: int = 0) -> ConjunctivePlan:
    """Relations of the tree are atoms; costed edges between attributes are joins; edges to values are selections. Shown
    are attributes that keywords touch, join attributes, and up to ``display`` more of each relation."""
    nodes = nodes_of(g, t.edges)
    joins, selections, shown = [], [], []
    for e in sorted(t.edges):
        edge = g.edges[e]
        if edge.kind in ("fk", "assoc"):
            joins.append((edge.a, edge.b))
            shown += [edge.a, edge.b]
    for n in sorted(nodes):
        if g.kinds[n] == "value":
            p = g.payload[n]
            selections.append((p["attribute"], p["keyword"]))
            shown.append(p["attribute"])
        elif g.kinds[n] == "attribute" and any(g.edges[e].kind == "keyword" for e in t.edges if n in (g.edges[e].a, g.edges[e].b)):
            shown.append(n)
    atoms = sorted({g.relation[n] for n in nodes if n in g.relation})
    for r in atoms if display else []:
        shown += [a for a in g.attributes_of(r) if a not in shown][:display]
    return ConjunctivePlan(query_id, t.cost, tuple(atoms), tuple(sorted(joins)), tuple(sorted(selections)), tuple(sorted(set(shown))), tuple(sorted(t.edges)))


def label(attr: str) -> str:
    return attr.replace(".", "_", 1)


def to_dataframe(plan: ConjunctivePlan, load: Loader) -> DataFrame:
    """One DataFrame of the plan's columns. Each atom is read with the columns it needs and its selections pushed to the
    scan; joins start from an atom with a selection and follow connecting conditions, so that none is a product. Spark
    picks the join strategy."""
    need: dict[str, set[str]] = {a: set() for a in plan.atoms}
    for a in (*plan.select, *(x for p in plan.joins for x in p), *(a for a, _ in plan.selections)):
        need[a.split(".", 1)[0]].add(a)
    frames = {}
    for r in plan.atoms:
        df = load(r)
        for a, k in plan.selections:
            if a.split(".", 1)[0] == r:
                df = df.where(F.array_contains(tokens(F.col(a.split(".", 1)[1])), k.lower()))
        frames[r] = df.select(*[F.col(a.split(".", 1)[1]).alias(label(a)) for a in sorted(need[r])])
    chosen = {a.split(".", 1)[0] for a, _ in plan.selections}
    order = sorted(plan.atoms, key=lambda r: (r not in chosen, r))
    inside, df, rest = {order[0]}, frames[order[0]], list(plan.joins)
    while len(inside) < len(plan.atoms):
        ready = [p for p in rest if len({x.split(".", 1)[0] for x in p} & inside) == 1]
        if not ready:
            raise ValueError("the plan's atoms are not connected")
        new = ({x.split(".", 1)[0] for x in ready[0]} - inside).pop()
        conditions = [p for p in rest if {x.split(".", 1)[0] for x in p} <= inside | {new}]
        kinds = dict(df.dtypes) | dict(frames[new].dtypes)
        on = [F.col(label(a)) == F.col(label(b)) if kinds[label(a)] == kinds[label(b)] or "string" not in (kinds[label(a)], kinds[label(b)]) else F.col(label(a)).cast("string") == F.col(label(b)).cast("string") for a, b in conditions]
        df = df.join(frames[new], on, "inner")
        inside.add(new)
        rest = [p for p in rest if p not in conditions]
    for a, b in rest:
        df = df.where(F.col(label(a)) == F.col(label(b)))
    return df.select(*[label(a) for a in plan.select])


def to_sql(plan: ConjunctivePlan) -> str:
    """The plan as SQL text; keywords are quoted, so that they stay text."""
    quoted = lambda x: "'" + x.replace("'", "''") + "'"
    token = lambda x: f"list_concat(string_split_regex(lower({x}), '\\s+'), string_split_regex(lower({x}), '[^a-z0-9]+'))"
    where = [f"{a} = {b}" for a, b in plan.joins] + [f"list_contains({token(a)}, {quoted(k.lower())})" for a, k in plan.selections]
    return f"SELECT {', '.join(f'{a} AS {label(a)}' for a in plan.select)} FROM {', '.join(plan.atoms)}" + (f" WHERE {' AND '.join(where)}" if where else "")


def align_columns(plans: list[ConjunctivePlan], g: SearchGraph, threshold: float = 1.0) -> list[dict[str, str]]:
    """For each plan, by cost: the output label of each of its columns. A column takes its own label if there is one,
    else the label of the attribute it is linked to by the cheapest edge under ``threshold`` that this plan does not
    fill, else a new one."""
    out, labels = [], []
    for plan in plans:
        mine: dict[str, str] = {a: a for a in plan.select if a in labels}
        for a in plan.select:
            if a in mine:
                continue
            options = []
            for e in g.adjacent.get(a, []):
                edge = g.edges[e]
                b = edge.other(a)
                if edge.kind in ("assoc", "fk") and g.cost(e) < threshold and b in labels and b not in mine.values() and b not in plan.select:
                    options.append((g.cost(e), b))
            mine[a] = min(options)[1] if options else a
        labels += [x for x in mine.values() if x not in labels]
        out.append({label(a): label(b) for a, b in mine.items()})
    return out


def outer_union(plans: list[ConjunctivePlan], names: list[dict[str, str]], load: Loader) -> DataFrame:
    """All plans' rows under aligned columns, with ``_cost``, ``_query_id`` and ``_edges`` of the plan they came from."""
    frames = []
    for plan, name in zip(plans, names, strict=True):
        df = to_dataframe(plan, load).withColumnsRenamed(name)
        frames.append(df.withColumns({"_cost": F.lit(plan.cost), "_query_id": F.lit(plan.query_id), "_edges": F.array(*map(F.lit, plan.edges))}))
    kinds: dict[str, set[str]] = {}
    for df in frames:
        for c, k in df.dtypes:
            kinds.setdefault(c, set()).add(k)
    mixed = {c for c, k in kinds.items() if len(k) > 1}
    frames = [df.withColumns({c: F.col(c).cast("string") for c in mixed if c in df.columns}) for df in frames]
    return reduce(lambda a, b: a.unionByName(b, allowMissingColumns=True), frames)


@dataclass
class RankedView:
    """A keyword query whose answers follow the costs of the graph."""

    graph: SearchGraph
    terminals: list[str]
    k: int
    load: Loader
    threshold: float = 1.0
    method: str = "auto"
    display: int = 0
    trees: list[QueryTree] = field(default_factory=list)
    plans: list[ConjunctivePlan] = field(default_factory=list)
    version: int = 0

    def refresh(self) -> bool:
        """Finds the trees again; says whether the view's queries or costs changed."""
        trees = [t for t in kbest(self.graph, self.terminals, self.k, self.method) if t.edges]
        changed = [(t.id, round(t.cost, 9)) for t in trees] != [(t.id, round(t.cost, 9)) for t in self.trees]
        self.trees = trees
        self.plans = [to_plan(t, self.graph, f"q{i}", self.display) for i, t in enumerate(trees)]
        self.version += changed
        return changed

    @property
    def alpha(self) -> float:
        """The cost of the k-th tree: nothing dearer can enter the view."""
        return self.trees[self.k - 1].cost if len(self.trees) >= self.k else float("inf")

    def frame(self) -> DataFrame | None:
        if not self.plans:
            return None
        return outer_union(self.plans, align_columns(self.plans, self.graph, self.threshold), self.load)

    def rows(self, limit: int) -> list:
        """The first ``limit`` answers. A query's cost is one for all of its rows, so queries run in the order of cost and
        the rest do not run at all once there are enough answers."""
        out: list = []
        names = align_columns(self.plans, self.graph, self.threshold)
        for plan, name in zip(self.plans, names, strict=True):
            if len(out) >= limit:
                break
            df = outer_union([plan], [name], self.load)
            cols = [c for c in df.columns if c != "_edges"]
            out += df.orderBy(*cols).limit(limit - len(out)).collect()
        return out

    def save(self, path: str) -> str:
        """Writes the answers under the view's version."""
        at = f"{path}/version={self.version}"
        if (df := self.frame()) is not None:
            df.write.mode("overwrite").parquet(at)
        return at


def keyword_view(spark: SparkSession, graph: SearchGraph, keywords: list[str], hits: list[tuple], k: int, load: Loader, **how) -> RankedView:
    from attrloom.plans.graph import expand

    q, terminals = expand(graph, keywords, hits)
    view = RankedView(q, terminals, k, load, **how)
    view.refresh()
    return view
