"""Inconsistencies of a merged ontology and their resolution in the master's favour.

A conflict is a key with member axioms: a ring of classes, two disjoint classes of which one lies below the other, an
individual under two disjoint classes. Each holds one or more minimal conflicting sets (a cycle; a path and the
disjointness; two typings, two paths and the disjointness). Axioms that may go have a place in one order, the least
confident first. Taking axioms in that order and dropping each that still belongs to a conflicting set drops exactly those
that are the first of some set of the merged ontology: whatever stands before them in a set would have gone already. So no
rounds are needed. Among all paths between two classes the one whose first axiom comes last decides; each conflict is then
settled by comparing numbers. Bounds are worked out towards disjoint classes, and from classes that a conflict was found
for, never between all classes: text gives rings of thousands of classes, which have millions of paths. Of rings only the
edges matter, and each is settled by when its ends come to lie in one ring, the edges taken from the last place to the first.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ontomerge.model import DISJOINT, INSTANCE, SUB_CLASS, Ontology
from ontomerge.operators import reason
from ontomerge.store import numbered, stored

#: key: names the conflict; (s, p, o, origin, confidence): a member.
MEMBER = ["kind", "key", "s", "p", "o", "origin", "confidence"]
KEY = ["s", "p", "o"]
#: Place in the order of what has to stay.
STAYS = 1 << 62
#: Class edges that are searched for rings as they are.
FEW = 100_000


def _placed(axioms: DataFrame) -> DataFrame:
    """Axioms with `w`, their place in the order; all stay where none is given."""
    return axioms if "w" in axioms.columns else axioms.withColumn("w", F.lit(STAYS))


def _edges(axioms: DataFrame, p: str) -> DataFrame:
    return axioms.where(F.col("p") == p).groupBy("s", "o").agg(F.max("w").alias("w"))


def _found(rows: DataFrame, kind: str, p: Column | None = None) -> DataFrame:
    """(kind, key, s, p, o, cut, left): `bound` is the place of the first of the rest of the best set that holds the axiom. It
    is cut if that comes after its own; it is part of a set that has to stay if both do."""
    cut = (F.col("w") < STAYS) & (F.col("bound") >= F.col("w"))
    left = (F.col("w") == STAYS) & (F.col("bound") == STAYS)
    out = rows if p is None else rows.withColumn("p", p)
    return out.groupBy("key", *KEY).agg(F.max(cut).alias("cut"), F.max(left).alias("left")).select(F.lit(kind).alias("kind"), "key", *KEY, "cut", "left")


def _members(found: DataFrame, axioms: DataFrame) -> DataFrame:
    return found.select("kind", "key", *KEY).join(axioms, KEY).select(*MEMBER)


def _bounds(edges: DataFrame, detect: str, ends: DataFrame, towards: bool) -> DataFrame:
    """(a, b, w): b is above a, from assertions alone or entailed, and the best path's first place; those from `ends` (x), or
    `towards` them."""
    asserted, x = edges.toDF("a", "b", "w"), ends.select(F.col("x").alias("b" if towards else "a"))
    if detect == "asserted":
        return asserted.join(x, x.columns, "left_semi")
    return reason.bottlenecks(asserted, ends=x)


def _reach(up: DataFrame, ends: DataFrame) -> DataFrame:
    """`up` and each of `ends` (x) with itself, which no axiom is needed for."""
    both = up.unionByName(ends.select(F.col("x").alias("a"), F.col("x").alias("b"), F.lit(STAYS).alias("w")))
    return stored(both.groupBy("a", "b").agg(F.max("w").alias("w")), "reach")


def _strong(n: int, edges: list[tuple[int, int]]) -> list[int]:
    """For each of n nodes the number of its strongly connected part (Tarjan's search, without recursion)."""
    after: list[list[int]] = [[] for _ in range(n)]
    for a, b in edges:
        after[a].append(b)
    seen, low, part, open_, count, parts = [0] * n, [0] * n, [-1] * n, [], 0, 0
    for root in range(n):
        if seen[root]:
            continue
        count += 1
        seen[root] = low[root] = count
        open_.append(root)
        path = [(root, iter(after[root]))]
        while path:
            a, rest = path[-1]
            for b in rest:
                if not seen[b]:
                    count += 1
                    seen[b] = low[b] = count
                    open_.append(b)
                    path.append((b, iter(after[b])))
                    break
                if part[b] < 0:
                    low[a] = min(low[a], seen[b])
            else:
                path.pop()
                if path:
                    low[path[-1][0]] = min(low[path[-1][0]], low[a])
                if low[a] == seen[a]:
                    while True:
                        b = open_.pop()
                        part[b] = parts
                        if b == a:
                            break
                    parts += 1
    return part


def ringed(edges: list[tuple[int, int, int]]) -> tuple[list[int], list[bool]]:
    """Edges (a, b, w) between nodes 0, 1, ...: the part of each node, and of each edge whether it lies on a ring of edges of
    its own w and greater ones.

    Such edges are those whose ends are in one strongly connected part of the edges from their w on. Edges come in by falling
    w; a range of times is cut in half. Ends that are together at its middle are looked at in the first half only, the others
    in the second one, with what is together taken as one node. So each edge is looked at once per halving.
    """
    times = {w: t for t, w in enumerate(sorted({w for *_, w in edges}, reverse=True))}
    n = 1 + max((max(a, b) for a, b, _ in edges), default=-1)
    whole, yes = _strong(n, [e[:2] for e in edges]), [False] * len(edges)
    todo = [(0, len(times) - 1, [(a, b, times[w], k) for k, (a, b, w) in enumerate(edges) if whole[a] == whole[b]])]
    while todo:
        first, last, some = todo.pop()
        if not some:
            continue
        mid, short = (first + last) // 2, {}
        some = [(short.setdefault(a, len(short)), short.setdefault(b, len(short)), t, k) for a, b, t, k in some]
        part = _strong(len(short), [(a, b) for a, b, t, _ in some if t <= mid])
        joined = [e for e in some if part[e[0]] == part[e[1]]]
        for *_, t, k in joined:
            if t > mid or first == last:
                yes[k] = t >= mid
        if first < last:
            todo.append((first, mid, [e for e in joined if e[2] <= mid]))
            todo.append((mid + 1, last, [(part[a], part[b], t, k) for a, b, t, k in some if part[a] != part[b]]))
    return whole, yes


def _rings(edges: DataFrame) -> DataFrame:
    """(s, o, w, bound, ring): edges within a ring of classes, which its smallest class names. `bound`: the edge's own place if
    it is the first of some ring, else 0. Of more than `FEW` edges, those that hang on rings without being in one go before; the edges
    left are looked at by one task, in memory that grows with their number, not with the pairs that they connect."""

    def settle(rows):
        import pandas as pd

        names = sorted({*rows["s"], *rows["o"]})
        at = {x: k for k, x in enumerate(names)}
        part, yes = ringed([(at[s], at[o], w) for s, o, w in zip(rows["s"], rows["o"], rows["w"].tolist(), strict=True)])
        ring: dict[int, str] = {}
        for k, x in enumerate(names):
            ring.setdefault(part[k], x)
        out = pd.DataFrame({"s": rows["s"], "o": rows["o"], "w": rows["w"], "bound": rows["w"].where(pd.Series(yes, index=rows.index, dtype=bool), 0), "ring": [ring[part[at[s]]] for s in rows["s"]]})
        return out[[part[at[s]] == part[at[o]] for s, o in zip(rows["s"], rows["o"], strict=True)]]

    inner = edges.join(reason.core(edges, enough=FEW), ["s", "o"], "left_semi").withColumn("all", F.lit(0))
    return inner.groupBy("all").applyInPandas(lambda rows: settle(rows), "s string, o string, w bigint, bound bigint, ring string")


def _cycles(axioms: DataFrame, up: DataFrame | None = None) -> DataFrame:
    edges = _edges(axioms, SUB_CLASS)
    if up is None:
        rows = stored(_rings(edges), "rings")
        return _found(rows.select(F.concat(F.lit("ring "), "ring").alias("key"), "s", "o", "w", "bound"), "subclass_cycle", F.lit(SUB_CLASS))
    back = stored(up.join(up.select(F.col("a").alias("b"), F.col("b").alias("a")), ["a", "b"]), "mutual")
    ring = back.groupBy("a").agg(F.least("a", F.min("b")).alias("ring")).withColumnRenamed("a", "s")
    rows = edges.join(back.select(F.col("a").alias("o"), F.col("b").alias("s"), F.col("w").alias("bound")), ["s", "o"]).join(ring, "s")
    bound = F.when(F.col("s") == F.col("o"), F.lit(STAYS)).otherwise(F.col("bound"))
    return _found(rows.select(F.concat(F.lit("ring "), "ring").alias("key"), "s", "o", "w", bound.alias("bound")), "subclass_cycle", F.lit(SUB_CLASS))


def _sides(axioms: DataFrame) -> DataFrame:
    """(x): what is declared disjoint with something else."""
    pairs = _edges(axioms, DISJOINT).where("s <> o")
    return stored(pairs.select(F.col("s").alias("x")).unionByName(pairs.select(F.col("o").alias("x"))).distinct(), "sides")


def _paths(ends: DataFrame, edges: DataFrame, up: DataFrame, detect: str) -> DataFrame:
    """(x, y, s, o, w, bound): edges on any path from x to y, for distinct `ends` (x, y); bound: of the rest of the path. `up`
    has what leads to any y."""
    ends = stored(ends, "ends")
    xs, ys = ends.select("x").distinct(), ends.select(F.col("y").alias("x")).distinct()
    start, end = _reach(_bounds(edges, detect, xs, False), xs), _reach(up, ys)
    from_x = ends.join(start.select(F.col("a").alias("x"), F.col("b").alias("s"), F.col("w").alias("w1")), "x").join(edges, "s")
    whole = from_x.join(end.select(F.col("a").alias("o"), F.col("b").alias("y"), F.col("w").alias("w2")), ["o", "y"])
    return whole.select("x", "y", "s", "o", "w", F.least("w1", "w2").alias("bound"))


def _disjoint_subsumption(axioms: DataFrame, up: DataFrame, detect: str) -> DataFrame:
    both = _edges(axioms, DISJOINT).where("s <> o").select(F.concat("s", F.lit(" | "), "o").alias("key"), F.col("s").alias("ds"), F.col("o").alias("do"), F.col("w").alias("wd"))
    ends = both.withColumn("x", F.col("ds")).withColumn("y", F.col("do")).unionByName(both.withColumn("x", F.col("do")).withColumn("y", F.col("ds")))
    hit = stored(ends.join(up.select(F.col("a").alias("x"), F.col("b").alias("y"), F.col("w").alias("best")), ["x", "y"]), "hits")
    path = _paths(hit.select("x", "y").distinct(), _edges(axioms, SUB_CLASS), up, detect).join(hit, ["x", "y"])
    path = path.select("key", "s", F.lit(SUB_CLASS).alias("p"), "o", "w", F.least("bound", "wd").alias("bound"))
    what = hit.select("key", F.col("ds").alias("s"), F.lit(DISJOINT).alias("p"), F.col("do").alias("o"), F.col("wd").alias("w"), F.col("best").alias("bound"))
    return _found(path.unionByName(what), "disjoint_subsumption")


def _disjoint_instance(axioms: DataFrame, up: DataFrame, detect: str) -> DataFrame:
    """Only classes below a disjoint one matter, so types are cut down to those first; an individual's classes then meet
    in one aggregation, and the pairs to test come from the disjointness table, not from pairing its types. Paths are found
    once for each pair of classes, however many individuals lie under them."""
    pairs = stored(_edges(axioms, DISJOINT).where("s <> o"), "pairs")
    sides = pairs.select(F.col("s").alias("d")).unionByName(pairs.select(F.col("o").alias("d"))).distinct()
    leads = up.select(F.col("a").alias("c"), F.col("b").alias("d"), F.col("w").alias("wp")).join(sides, "d")
    leads = leads.unionByName(sides.select("d", F.col("d").alias("c"), F.lit(STAYS).alias("wp"))).groupBy("c", "d").agg(F.max("wp").alias("wp"))
    typed = _edges(axioms, INSTANCE).select(F.col("s").alias("i"), F.col("o").alias("c"), F.col("w").alias("wt")).join(stored(leads, "leads"), "c")
    typed = stored(typed, "typed")
    best = typed.groupBy("i", "d").agg(F.max(F.least("wt", "wp")).alias("v"))
    under = best.groupBy("i").agg(F.map_from_entries(F.collect_list(F.struct("d", "v"))).alias("ds")).where("size(ds) > 1")
    clash = under.select("i", "ds", F.explode(F.map_keys("ds")).alias("s")).join(pairs, "s").where(F.array_contains(F.map_keys("ds"), F.col("o")))
    clash = clash.select("i", "s", "o", F.col("w").alias("wd"), F.element_at("ds", F.col("s")).alias("vs"), F.element_at("ds", F.col("o")).alias("vo"))
    clash = stored(clash.withColumn("key", F.concat_ws(" | ", "i", "s", "o")), "clash")
    ends = clash.select("key", "i", F.col("s").alias("d"), F.least("vo", "wd").alias("rest")).unionByName(clash.select("key", "i", F.col("o").alias("d"), F.least("vs", "wd").alias("rest")))
    guilty = stored(ends.join(typed, ["i", "d"]), "guilty")
    types = guilty.select("key", F.col("i").alias("s"), F.lit(INSTANCE).alias("p"), F.col("c").alias("o"), F.col("wt").alias("w"), F.least("wp", "rest").alias("bound"))
    wanted = guilty.where("c <> d").select(F.col("c").alias("x"), F.col("d").alias("y"))
    path = stored(_paths(wanted.distinct(), _edges(axioms, SUB_CLASS), up, detect), "paths")
    path = path.join(guilty.withColumnsRenamed({"c": "x", "d": "y"}), ["x", "y"]).select("key", "s", F.lit(SUB_CLASS).alias("p"), "o", "w", F.least("bound", "wt", "rest").alias("bound"))
    what = clash.select("key", "s", F.lit(DISJOINT).alias("p"), "o", F.col("wd").alias("w"), F.least("vs", "vo").alias("bound"))
    return _found(types.unionByName(path).unionByName(what), "disjoint_instance")


def _leading(axioms: DataFrame, detect: str, sides: DataFrame) -> DataFrame:
    """(a, b, w): what lies below anything declared disjoint."""
    return stored(_bounds(_edges(axioms, SUB_CLASS), detect, sides, True), "up")


def _all(axioms: DataFrame, detect: str) -> DataFrame:
    """(kind, key, s, p, o, cut, left) of all conflicts."""
    rings, sides = _cycles(axioms), _sides(axioms)
    if sides.isEmpty():
        return rings
    up = _leading(axioms, detect, sides)
    return rings.unionByName(_disjoint_subsumption(axioms, up, detect)).unionByName(_disjoint_instance(axioms, up, detect))


def find_cycles(onto: Ontology, up: DataFrame | None = None) -> DataFrame:
    """Members of class cycles: edges within a ring, which is the key. An edge from a class to itself counts.

    With the entailed closure at hand (`up`), an edge is in a ring if its end leads back to its start.
    """
    if up is not None and "w" not in up.columns:
        up = up.withColumn("w", F.lit(STAYS))
    return _members(_cycles(_placed(onto.axioms), up), onto.axioms)


def find_disjoint_subsumption(onto: Ontology, detect: str = "entailed") -> DataFrame:
    """Classes that are disjoint although one is below the other: the disjointness and the edges between them."""
    axioms = _placed(onto.axioms)
    return _members(_disjoint_subsumption(axioms, _leading(axioms, detect, _sides(axioms)), detect), onto.axioms)


def find_disjoint_instance(onto: Ontology, detect: str = "entailed") -> DataFrame:
    """Individuals under two disjoint classes: their typings, the edges that lead there, and the disjointness."""
    axioms = _placed(onto.axioms)
    return _members(_disjoint_instance(axioms, _leading(axioms, detect, _sides(axioms)), detect), onto.axioms)


def find(onto: Ontology, detect: str = "entailed") -> DataFrame:
    """Members of all conflicts."""
    return _members(_all(_placed(onto.axioms), detect), onto.axioms)


def placed(axioms: DataFrame, free: Column, order: str = "confidence") -> DataFrame:
    """Axioms with `w`: those that are `free` to go are numbered, the least confident first (unknown confidence before all)
    or by name; the others stay."""
    by = [F.asc_nulls_first("confidence")] if order == "confidence" else []
    part = axioms.where(F.col("p").isin(SUB_CLASS, DISJOINT, INSTANCE)).withColumn("free", F.coalesce(free, F.lit(False)))
    some = numbered(part.where("free"), *by, F.asc("s"), F.asc("p"), F.asc("o")).withColumnRenamed("number", "w")
    return stored(some.unionByName(part.where("not free").withColumn("w", F.lit(STAYS))).drop("free"), "placed")


def resolve(onto: Ontology, detect: str = "entailed", favour: DataFrame | None = None, order: str = "confidence", bridge_removable: bool = True) -> tuple[Ontology, DataFrame]:
    """The ontology without what conflicts with the master, and the log of conflicts.

    Only axioms that aren't the master's may go (nor the bridge's, in the strict reading). The log has one row per conflict
    met: kind, key, its members, what was removed for it, and whether that resolved it; and one for what had to stay of it,
    if anything did. `favour` (s, p, o) names learned assertions that the user wants kept; where they are left in conflict,
    the master's axioms in the same conflicts may go, but no disjointness.
    """
    free = F.col("origin") != "master"
    if not bridge_removable:
        free = free & (F.col("origin") != "bridge")
    axioms = onto.axioms
    if favour is not None:
        wanted = stored(favour.select(*KEY).distinct(), "favour")
        axioms = axioms.join(wanted.withColumn("wanted", F.lit(True)), KEY, "left")
        free = free & F.col("wanted").isNull()
    axioms, entries = _settled(axioms, free, detect, order)
    if favour is not None:
        hurt = entries.where(F.col("left")).join(wanted, KEY, "left_semi").select("kind", "key").distinct()
        may = entries.where("not cut").join(hurt, ["kind", "key"], "left_semi").where(F.col("p") != DISJOINT).select(*KEY).distinct()
        marked = axioms.join(may.withColumn("may", F.lit(True)), KEY, "left")
        axioms, more = _settled(marked, F.col("may") & (F.col("origin") == "master") & F.col("wanted").isNull(), detect, order)
        solved = more.groupBy("kind", "key").agg(F.max("left").alias("still"))
        entries = entries.join(solved, ["kind", "key"], "left").withColumn("left", F.col("left") & F.coalesce("still", F.lit(False))).drop("still")
        entries = stored(entries.unionByName(more.where("cut")), "conflicts")
        axioms = axioms.drop("may", "wanted")
    return Ontology(axioms, onto.entities), _logged(entries)


def _settled(axioms: DataFrame, free: Column, detect: str, order: str) -> tuple[DataFrame, DataFrame]:
    """Axioms without those that are cut, and members of all conflicts (kind, key, s, p, o, confidence, cut, left)."""
    rows = placed(axioms, free, order)
    found = stored(_all(rows, detect).join(rows.select(*KEY, "confidence"), KEY), "conflicts")
    gone = stored(found.where("cut").select(*KEY).distinct(), "gone")
    found = found.drop("cut").join(gone.withColumn("cut", F.lit(True)), KEY, "left").withColumn("cut", F.coalesce("cut", F.lit(False)))
    return stored(axioms.join(gone, KEY, "left_anti"), "axioms"), stored(found.select("kind", "key", *KEY, "confidence", "cut", "left"), "conflicts")


def _logged(entries: DataFrame) -> DataFrame:
    said = F.concat_ws(" ", *KEY)
    some = lambda which: F.array_sort(F.collect_set(F.when(which, said) if which is not None else said))
    per = entries.groupBy("kind", "key").agg(some(None).alias("members"), some(F.col("cut")).alias("removed"), some(F.col("left")).alias("kept"), F.min(F.when(F.col("cut"), F.col("confidence"))).alias("confidence"))
    solved = per.where("size(removed) > 0").select("kind", "key", "members", "removed", "confidence", F.lit("learned_removed").alias("resolution"))
    none = F.array().cast("array<string>")
    stays = per.where("size(kept) > 0").select("kind", "key", F.col("kept").alias("members"), none.alias("removed"), F.lit(None).cast("double").alias("confidence"), F.lit("kept_master_only").alias("resolution"))
    return solved.unionByName(stays)


def explain(log: DataFrame) -> DataFrame:
    """The log with a plain sentence for each conflict."""
    what = F.coalesce(
        F.when(F.col("kind") == "subclass_cycle", F.lit("These classes lie below each other in a circle")),
        F.when(F.col("kind") == "disjoint_subsumption", F.lit("Two classes are declared disjoint although one lies below the other")),
        F.lit("Something belongs to two classes that are declared disjoint"),
    )
    done = F.when(F.col("resolution") == "learned_removed", F.concat(F.lit("dropped: "), F.array_join("removed", "; "), F.lit(" (confidence "), F.coalesce(F.format_number("confidence", 2), F.lit("unknown")), F.lit(")")))
    done = done.otherwise(F.lit("all statements are the master's, nothing was changed"))
    return log.withColumn("message", F.concat(what, F.lit(" ["), "key", F.lit("]: "), done, F.lit(".")))
