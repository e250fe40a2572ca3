"""Integration methods on small fixtures, by hand and by brute force."""

from __future__ import annotations

import itertools
import random

import pytest
from pyspark.sql import functions as F

from ontomerge.functions import labels as L
from ontomerge.functions.jaro import jaro_winkler_of
from ontomerge.model import GROUNDS, INSTANCE, Ontology
from ontomerge.operators import align, augment, learn, merge, metrics, negotiate, reason, repair, score, suggest
from ontomerge.plans import integration as I

AXIOM = "s string, p string, o string, origin string, confidence double"
ENTITY = "id string, kind string, label string"


def onto(spark, axioms, kinds=None):
    rows = [(*a, "master", None) if len(a) == 3 else a for a in axioms]
    ids = sorted({x for a in rows for x in (a[0], a[2])} | set(kinds or {}))
    return Ontology(spark.createDataFrame(rows, AXIOM), spark.createDataFrame([(i, (kinds or {}).get(i, "class"), i) for i in ids], ENTITY))


def triples(df):
    return {(r.s, r.p, r.o) for r in df.select("s", "p", "o").collect()}


# labels


def test_labels(spark):
    cases = {"DiagnosisProcedure": "diagnosis procedure", "diagnostic-procedure": "diagnostic procedure", "a_b  c": "a b c", "http://x.org/o#ImmuneDysfunction": "immune dysfunction", "": "", "CT": "ct", "é-Ü": "é ü", None: None}
    rows = spark.createDataFrame([(k,) for k in cases], "x string").select("x", L.norm(F.col("x")).alias("n"), L.squash(F.col("x")).alias("q"), L.tokens(F.col("x")).alias("t")).collect()
    assert {r.x: r.n for r in rows} == cases
    assert all(r.n is None or (r.q == r.n.replace(" ", "") and r.t == r.n.split(" ")) for r in rows)


def levenshtein(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        row, last = [i] + row[1:], row
        for j, y in enumerate(b, 1):
            row[j] = min(last[j] + 1, row[j - 1] + 1, last[j - 1] + (x != y))
    return row[-1]


def test_edit_blocking_loses_no_pair(spark):
    rng = random.Random(1)
    words = ["".join(rng.choice("abc") for _ in range(rng.randrange(1, 7))) for _ in range(60)]
    left, right = [(f"l{i}", "class", w) for i, w in enumerate(words[:30])], [(f"m{i}", "class", w) for i, w in enumerate(words[30:])]
    got = {(r.e_l, r.e_m): r.strength for r in align.edit_distance(spark.createDataFrame(left, ENTITY), spark.createDataFrame(right, ENTITY)).collect()}
    want = {(a[0], b[0]): round(1 - levenshtein(a[2], b[2]) / max(len(a[2]), len(b[2])), 6) for a in left for b in right if levenshtein(a[2], b[2]) <= 2}
    assert got == want


def test_jaro_winkler():
    assert jaro_winkler_of("martha", "marhta") == pytest.approx(0.961111, abs=1e-6)
    assert jaro_winkler_of("", "") == 1 and jaro_winkler_of("a", "") == 0 and jaro_winkler_of("ab", "cd") == 0


def test_vector_search_in_blocks_is_exact(spark):
    rng = random.Random(2)
    rows = [(i, [rng.gauss(0, 1) for _ in range(8)]) for i in range(200)] + [(500, None)]
    v = spark.createDataFrame(rows, "id bigint, vec array<double>")
    for size in (1 << 20, 600):
        got = {(r.e_l, r.e_m) for r in align.vector_sim(v.where("id % 20 = 0"), v, k=2, block_bytes=size).collect()}
        want = set()
        for i, a in rows:
            if i % 20 == 0 and a:
                cos = sorted(((-sum(x * y for x, y in zip(a, b, strict=True)) / (sum(x * x for x in a) ** 0.5 * sum(y * y for y in b) ** 0.5), j) for j, b in rows if b))[:2]
                want |= {(i, j) for _, j in cos}
        assert got == want


# negotiation


def preferred_sets(args, attacks):
    best = []
    for n in range(len(args), -1, -1):
        for s in map(set, itertools.combinations(args, n)):
            free = all((a, b) not in attacks for a in s for b in s)
            defended = free and all(any((d, x) in attacks for d in s) for a in s for x in args if (x, a) in attacks)
            if defended and not any(s < b for b in best):
                best.append(s)
    return best


def test_argumentation_equals_preferred_sets(spark):
    grounds, rows = GROUNDS[:3], []
    for pro in itertools.chain.from_iterable(itertools.combinations(grounds, n) for n in range(1, 3)):
        for con in itertools.chain.from_iterable(itertools.combinations(grounds, n) for n in range(3)):
            rows.append((f"{pro}{con}", "m", "class", "equiv", 1.0, sorted(pro), sorted(con)))
    both = spark.createDataFrame(rows, "e_l string, e_m string, kind string, relation string, strength double, pro array<string>, con array<string>")
    audiences = (negotiate.Preferences.terminological("a"), negotiate.Preferences.structural("b"))
    got = {r.e_l: r.status for r in negotiate.settled(both, audiences).collect()}
    for key, *_, pro, con in rows:
        views = []
        for a in audiences:
            args = [("+", g) for g in pro] + [("-", g) for g in con]
            rank = {g: k for k, g in enumerate(a.order)}
            attacks = {(x, y) for x in args for y in args if x[0] != y[0] and rank[x[1]] <= rank[y[1]]}
            sets = preferred_sets(args, attacks)
            views.append((all(any(x[0] == "+" for x in s) for s in sets), any(any(x[0] == "+" for x in s) for s in sets)))
        want = "agreed" if all(v[0] for v in views) else "agreeable" if all(v[1] for v in views) else "subjective" if any(v[1] for v in views) else "rejected"
        assert got[key] == want, (key, views)


def test_one_to_one_and_identity(spark):
    rows = [("a", "x", 0.9), ("a", "y", 0.8), ("b", "x", 0.85), ("b", "y", 0.7), ("c", "y", 0.7), ("c", "z", 0.1)]
    agreed = spark.createDataFrame([(a, b, "class", "equiv", s) for a, b, s in rows] + [("a", "w", "class", "sub", 0.5)], "e_l string, e_m string, kind string, relation string, strength double")
    got = {(r.e_l, r.e_m) for r in negotiate.one_to_one(agreed).collect()}
    assert got == {("a", "x"), ("b", "y"), ("c", "z"), ("a", "w")}
    cand = agreed.withColumn("method", F.lit("m")).withColumn("ground", F.lit("T"))
    assert negotiate.identity(cand.unionByName(cand)).count() == 7


def test_preferences_follow_structure():
    P = negotiate.derive_preferences
    assert P("x", 1, 3, 0).order[0] == "T" and P("x", 4, 3, 9).order[0] == "E" and P("x", 4, 3, 0).order[0] == "ES" and P("x", 1, 1, 9).order[:2] == ("T", "E")
    with pytest.raises(ValueError):
        negotiate.Preferences("x", ("T",))


# reasoning


def brute_closure(edges):
    out = set(edges)
    while True:
        more = {(a, d) for a, b in out for c, d in out if b == c} - out
        if not more:
            return out
        out |= more


@pytest.mark.parametrize("seed", [1, 2])
def test_closure_cycles_and_depth_equal_brute_force(spark, seed):
    rng = random.Random(seed)
    edges = {(f"n{rng.randrange(14)}", f"n{rng.randrange(14)}") for _ in range(16)}
    df = spark.createDataFrame(list(edges), "s string, o string")
    want = brute_closure(edges)
    for mode in ("frontier", "doubling"):
        assert {tuple(r) for r in reason.closure(df, mode).collect()} == want
    ring = {(a, b) for a, b in edges if (b, a) in want}
    assert {(r.s, r.o) for r in reason.cycles(df).collect()} == ring
    o = onto(spark, [(a, "sub_class_of", b) for a, b in edges])
    up = reason.closure(df)
    assert triples(repair.find_cycles(o)) == triples(repair.find_cycles(o, up))
    names = {r.id: r.name for r in reason.canonical(df).collect()}
    assert all(names[a] == names[b] for a, b in edges) and all(n <= i for i, n in names.items())


def test_instances_and_realisation(spark):
    o = onto(spark, [("a", "sub_class_of", "b"), ("b", "sub_class_of", "c"), ("i", "instance_of", "a"), ("j", "instance_of", "c")])
    assert {r.s for r in reason.instances_of(o, "b").collect()} == {"i"} and {r.s for r in reason.instances_of(o, "c").collect()} == {"i", "j"}
    assert {tuple(r) for r in reason.realise(o.where(INSTANCE), reason.closure(o.where("sub_class_of"))).collect()} == {("i", "a"), ("i", "b"), ("i", "c"), ("j", "c")}
    assert metrics.depth(o) == 2


# repair


def conflict_onto(spark):
    return onto(spark, [
        ("a", "sub_class_of", "b"), ("b", "sub_class_of", "a", "learned", 0.5), ("b", "sub_class_of", "c", "learned", 0.2), ("c", "sub_class_of", "b", "learned", 0.9),
        ("d", "disjoint_with", "e"), ("d", "sub_class_of", "m", "learned", 0.3), ("m", "sub_class_of", "e", "learned", 0.6),
        ("i", "instance_of", "d"), ("i", "instance_of", "e", "learned", 0.9), ("x", "sub_class_of", "y"), ("y", "sub_class_of", "x"), ("z", "sub_class_of", "z", "learned", None),
    ], {"i": "individual"})


def test_repair_keeps_the_master_and_removes_the_weakest(spark):
    o = conflict_onto(spark)
    fixed, log = repair.resolve(o)
    gone = triples(o.axioms) - triples(fixed.axioms)
    assert gone == {("b", "sub_class_of", "c"), ("b", "sub_class_of", "a"), ("d", "sub_class_of", "m"), ("i", "instance_of", "e"), ("z", "sub_class_of", "z")}
    assert repair.find(fixed).where("origin <> 'master'").count() == 0
    kept = log.where("resolution = 'kept_master_only'").collect()
    assert len(kept) == 1 and kept[0].kind == "subclass_cycle"
    assert all(r.message for r in repair.explain(log).collect())
    again, _ = repair.resolve(fixed)
    assert triples(again.axioms) == triples(fixed.axioms)
    total = metrics.conflict_summary(log).agg(F.sum("found")).first()[0]
    assert total == log.count()


def conflicts_of(axioms):
    """Minimal conflicting sets of a small ontology, by trying all paths and cycles."""
    edges = [a for a in axioms if a[1] == "sub_class_of"]

    def paths(x, y):
        if x == y:
            yield frozenset()
        todo = [(x, (x,), frozenset())]
        while todo:
            at, seen, used = todo.pop()
            for e in edges:
                if e[0] == at and e not in used:
                    if e[2] == y:
                        yield used | {e}
                    if e[2] not in seen:
                        todo.append((e[2], (*seen, e[2]), used | {e}))

    sets = [p for c in {e[0] for e in edges} for p in paths(c, c) if p]
    types = [a for a in axioms if a[1] == "instance_of"]
    for d in (a for a in axioms if a[1] == "disjoint_with"):
        sets += [p | {d} for x, y in ((d[0], d[2]), (d[2], d[0])) for p in paths(x, y) if p]
        sets += [{d, t, u} | p | q for t in types for u in types if t[0] == u[0] for p in paths(t[2], d[0]) for q in paths(u[2], d[2])]
    return sets


def test_repair_equals_taking_the_weakest_one_by_one(spark):
    """Axioms in order, the least confident first: each that is still in a conflicting set goes."""
    for seed in range(4):
        rng = random.Random(seed)
        names = "abcdefg"
        rows = {}
        for _ in range(13):
            rows[rng.choice(names), "sub_class_of", rng.choice(names)] = None
        for _ in range(3):
            rows[(*rng.sample(names, 2),)[0], "disjoint_with", rng.choice(names)] = None
        for _ in range(6):
            rows[rng.choice("xy"), "instance_of", rng.choice(names)] = None
        axioms = [(*k, "master", None) if rng.random() < 0.25 else (*k, "learned", rng.choice([None, 0.2, 0.4, 0.4, 0.9])) for k in rows if k[1] != "disjoint_with" or k[0] != k[2]]
        left = {a[:3] for a in axioms}
        sets = conflicts_of(left)
        for a in sorted((a for a in axioms if a[3] == "learned"), key=lambda a: (a[4] is not None, a[4] or 0, a[:3])):
            if any(a[:3] in s and s <= left for s in sets):
                left.discard(a[:3])
        fixed, log = repair.resolve(onto(spark, axioms, {"x": "individual", "y": "individual"}))
        assert triples(fixed.axioms) == left
        removed = {x for r in log.collect() for x in r.removed}
        assert removed == {" ".join(a[:3]) for a in axioms} - {" ".join(k) for k in left}
        stays = any(s <= left for s in sets)
        assert stays == (log.where("resolution = 'kept_master_only'").count() > 0)


def test_a_long_ring_needs_no_rounds(spark):
    n = 120
    rows = [(f"c{i}", "sub_class_of", f"c{(i + 1) % n}", "learned", round(0.2 + (i * 37 % n) / 200, 4)) for i in range(n)]
    rows += [(f"c{(i + 1) % n}", "sub_class_of", f"c{i}", "learned", 0.1) for i in range(n)]
    fixed, log = repair.resolve(onto(spark, rows))
    assert fixed.axioms.count() == n - 1 and repair.find(fixed).isEmpty() and log.count() == 1
    assert triples(onto(spark, rows).axioms) - triples(fixed.axioms) == {(a, p, b) for a, p, b, _, c in rows if c == 0.1} | {("c0", "sub_class_of", "c1")}


def test_string_keys_lose_no_pair(spark):
    rng = random.Random(5)
    words = ["form", "from", "ct", "ctscan", "a", "ba", "aa", "abcabc", "martha", "marhta"] + ["".join(rng.choice("abcd") for _ in range(rng.randrange(1, 9))) for _ in range(50)]
    left, right = [(f"l{i}", "class", w) for i, w in enumerate(words)], [(f"m{i}", "class", w) for i, w in enumerate(words[::-1])]
    l, r = spark.createDataFrame(left, ENTITY), spark.createDataFrame(right, ENTITY)
    got = {(x.e_l, x.e_m) for x in align.string_sim(l, r, "jaro_winkler", 0.85).collect()}
    assert got == {(a[0], b[0]) for a in left for b in right if jaro_winkler_of(a[2], b[2]) >= 0.85}
    got = {(x.e_l, x.e_m): x.strength for x in align.string_sim(l, r, "containment").collect()}
    assert got == {(a[0], b[0]): round(min(len(a[2]), len(b[2])) / max(len(a[2]), len(b[2])), 6) for a in left for b in right if a[2] in b[2] or b[2] in a[2]}
    many = [(f"x{i}", "class", " ".join(rng.sample(["red", "blue", "bolt", "ring", "cap", "old", "new"], rng.randrange(1, 5)))) for i in range(40)]
    both = spark.createDataFrame(many, ENTITY)
    sim = lambda a, b: len(set(a.split()) & set(b.split())) / len(set(a.split()) | set(b.split()))
    for least in (0.0, 0.5, 0.75):
        got = {(x.e_l, x.e_m) for x in align.string_sim(both, both, "jaccard", least).collect()}
        assert got == {(a[0], b[0]) for a in many for b in many if sim(a[2], b[2]) > 0 and sim(a[2], b[2]) >= least}
    with pytest.raises(ValueError):
        align.string_sim(l, r, "jaro_winkler", 0.5)


def test_equal_vectors_in_order_of_ids(spark):
    v = spark.createDataFrame([(5, [1.0, 0.0]), (9, [1.0, 0.0]), (3, [1.0, 0.0]), (1, [0.0, 1.0])], "id bigint, vec array<double>")
    assert [r.e_m for r in align.vector_sim(v.where("id = 9"), v, k=1).collect()] == [3]


def test_repair_favours_what_the_user_wants(spark):
    o = onto(spark, [("a", "sub_class_of", "b"), ("b", "sub_class_of", "a", "learned", 0.5)])
    favour = spark.createDataFrame([("b", "sub_class_of", "a")], "s string, p string, o string")
    assert triples(repair.resolve(o, favour=favour)[0].axioms) == {("b", "sub_class_of", "a")}


def test_asserted_detection_sees_less(spark):
    o = onto(spark, [("d", "disjoint_with", "e"), ("d", "sub_class_of", "m", "learned", 0.3), ("m", "sub_class_of", "e", "learned", 0.6)])
    assert repair.find_disjoint_subsumption(o, "asserted").count() == 0 and repair.find_disjoint_subsumption(o).count() == 3


def test_xml_holds_the_whole_schema(spark, tmp_path):
    from ontomerge.sources import formats

    rows = [("a", p, "b c") for p in formats.ELEMENTS] + [("a", "sub_class_of", "d"), ("i", "instance_of", "a"), ("i", "knows", "j")]
    formats.write_xml(spark.createDataFrame(rows, "s string, p string, o string"), f"file://{tmp_path}/x")
    assert triples(formats.read_xml(spark, f"file://{tmp_path}/x")) == set(rows) - {("i", "knows", "j")}


# the worked example


def test_worked_example(spark):
    m, l, b = I.worked_example(spark)
    merged, out, log = I.merged_and_repaired(m, l, b, I.Options())
    assert triples(m.axioms) <= triples(out.axioms)
    assert [(r.kind, r.removed) for r in log.collect()] == [("subclass_cycle", ["Disease sub_class_of Dysfunction"])]
    inferred = triples(out.axioms.where("origin = 'inferred'"))
    assert inferred == {("l:cerebellar-astrocytoma", INSTANCE, "Manifestation"), ("l:CT", INSTANCE, "DiagnosisProcedure")}
    new = augment.additions(out, m)
    assert new.count() == 7
    scored = score.score(new, out.entities, I.PREFERRED, I.UNWANTED)
    ranked = score.ranked(scored).orderBy("rnk").collect()
    assert ranked[0].score == pytest.approx(2 / 3, abs=1e-6) and ranked[0].o == "AstroCytoma"
    assert sorted(r.score for r in ranked) == pytest.approx(sorted([0.666667, 0.333333, -0.333333, -0.333333, 0, 0.333333, -1]), abs=1e-6)  # this engine's own values
    swapped = {r.s: r.score for r in score.score(new, out.entities, I.UNWANTED, I.PREFERRED).where("p = 'instance_of' and o = 'AstroCytoma'").collect()}
    assert swapped == {"l:cerebellar-astrocytoma": pytest.approx(-2 / 3, abs=1e-6)}
    said = suggest.render(scored, out.entities, m).collect()
    assert "A new class IMMUNE DYSFUNCTION lies below the class DYSFUNCTION." in {r.sentence for r in said}
    m2, l2, b2 = I.worked_example(spark, as_drawn=True)
    drawn = I.merged_and_repaired(m2, l2, b2, I.Options())[1]
    assert triples(drawn.axioms.where("origin = 'inferred'")) == {("l:cerebellar-astrocytoma", INSTANCE, "Procedure"), ("l:CT", INSTANCE, "Manifestation")}
    keep = merge.merge(m, l, b, "keep")
    assert {(r.name, r.other) for r in merge.synonyms(keep).collect()} >= {("Dysfunction", "dysfunction")}


def test_empty_learned_side_changes_nothing(spark):
    m, l, b = I.worked_example(spark)
    _, out, _ = I.merged_and_repaired(m, Ontology(l.axioms.limit(0), l.entities.limit(0)), b.limit(0), I.Options())
    assert triples(out.axioms) == triples(m.axioms)


def test_augmentation_of_class_links_and_unknown_properties(spark):
    o = onto(spark, [("P", "domain", "D"), ("P", "range", "R"), ("P", "domain", "L", "learned", 0.5), ("a", "P", "b", "learned", 0.7), ("i", "P", "j", "learned", 0.6), ("i", "Q", "j", "learned", 0.6), ("m", "P", "n")], {"i": "individual", "j": "individual", "P": "property", "m": "individual", "n": "individual"})
    assert triples(augment.subclasses(o)) == {("a", "sub_class_of", "D"), ("b", "sub_class_of", "R")}
    assert triples(augment.instances(o)) == {("i", INSTANCE, "D"), ("j", INSTANCE, "R")}
    assert ("i", INSTANCE, "L") in triples(augment.instances(o, schema_origin=None))
    sub = onto(spark, [("Q", "sub_property_of", "P"), ("P", "domain", "D"), ("i", "Q", "j", "learned", 0.6)], {"i": "individual", "j": "individual"})
    assert triples(augment.instances(sub, inherit=True)) == {("i", INSTANCE, "D")}


# relevance


def brute_rel(label, words, t=3, alpha=1.0, beta=0.5, min_contain=0):
    import re

    norm = re.sub(r"[-_ ]+", " ", re.sub("([a-z])([A-Z])", r"\1 \2", re.sub("^.*[#/]", "", label))).lower().strip()
    words = score.words(words)

    def near(x):
        if x == "":
            return 0.0
        if any((x in w and len(x) >= min_contain) or w in x for w in words):
            return 1.0
        d = min(levenshtein(x, w) for w in words)
        return max(0.0, 1 - alpha * d / t) if t and d <= t else 0.0

    whole = near(norm.replace(" ", ""))
    return whole or max(0.0, beta * max(map(near, norm.split(" "))))


def test_relevance_equals_brute_force(spark):
    labels = ["scanning", "scan", "scam", "CT", "immune-dysfunction", "disfunktion", "DiscoveredUsing", "discovery tool", "xyz", "", "a", "dysfunctoin", "procedure scannin"]
    words = ["Scanning", "discover", "dysfunction"]
    for how in ({}, {"t": 0}, {"t": 1, "alpha": 0.5}, {"part_discount": 0.0}, {"min_contain": 3}):
        out = spark.createDataFrame([(x,) for x in labels], "l string").select("l", score.label_rel(F.col("l"), words, **how).alias("r")).collect()
        brute = {"beta" if k == "part_discount" else k: v for k, v in how.items()}
        assert {r.l: r.r for r in out} == {x: pytest.approx(brute_rel(x, words, **brute)) for x in labels}
    assert spark.range(1).select(score.label_rel(F.lit("a"), []).alias("r")).first().r == 0


def test_rank_is_total_and_loses_nothing(spark):
    rows = [(f"s{i % 7}", "p", f"o{i}", float(i % 3)) for i in range(200)]
    df = spark.createDataFrame(rows, "s string, p string, o string, score double")
    want = [(r[0], r[1], r[2]) for r in sorted(rows, key=lambda r: (-r[3], *r[:3]))]
    for n in (1, 5):
        got = score.ranked(df.repartition(n)).orderBy("rnk").collect()
        assert [(r.s, r.p, r.o) for r in got] == want and [r.rnk for r in got] == list(range(1, 201))
    assert score.present(df, min_score=1.0, top_k=5).count() == 5


# measures


def test_placement_by_brute_force(spark):
    rng = random.Random(3)
    items = [(i, rng.choice([-1.0, -0.5, 0.0, 0.5]), rng.choice([-1, 0, 1])) for i in range(40)]
    row = metrics.placement(spark.createDataFrame([x[:2] for x in items], "item int, score double"), spark.createDataFrame([(x[0], x[2]) for x in items], "item int, level int")).first()
    con = sum(a[2] > b[2] for a in items for b in items if a[1] > b[1])
    dis = sum(a[2] < b[2] for a in items for b in items if a[1] > b[1])
    assert row.kendall == pytest.approx(con / (con + dis), abs=1e-6)
    order = sorted(items, key=lambda x: (-x[1], -x[2]))
    best = [0] * len(order)
    for i, x in enumerate(order):
        best[i] = 1 + max([best[j] for j in range(i) if order[j][2] >= x[2]], default=0)
    assert row.lis == pytest.approx(max(best) / 40, abs=1e-6)
    assert row.bucket == pytest.approx(sum((s > 0) - (s < 0) == lv for _, s, lv in items) / 40, abs=1e-6)


def test_votes_and_burden(spark):
    v = spark.createDataFrame([(1, 1, 1, 1), (1, 1, 2, -1), (1, 2, 1, 1), (2, 1, 1, 1), (2, 2, 1, 0)], "change_id int, user_id int, ts int, vote int")
    assert {(r.change_id, r.votes, r.pos, r.accepted) for r in metrics.tally(v, quorum=2).collect()} == {(1, 2, 1, True), (2, 1, 1, False)}
    assert not metrics.tally(v, quorum=2, strict=True).where("accepted").count()
    s = spark.createDataFrame([("a", "p", "x", 0.1), ("b", "p", "x", 0.9), ("c", "p", "x", 0.5)], "s string, p string, o string, score double")
    row = metrics.burden(s, 0.4, s.where("s in ('b', 'c')")).first()
    assert (row.additions, row.eliminated, row.read_sorted, row.read_unsorted) == (3, 1, 2, 3)


# life cycle


def test_versions(spark, tmp_path):
    from ontomerge.sources.versions import VersionStore

    store = VersionStore(spark, f"file://{tmp_path}/v")
    assert store.latest() == 0
    m, _, _ = I.worked_example(spark)
    assert store.snapshot(m.axioms, "a") == 1
    new = spark.createDataFrame([("N", "sub_class_of", "Disease")], "s string, p string, o string")
    assert store.commit(new, "b") == 2
    assert {tuple(r) for r in store.between(1, 2).collect()} == {("N", "sub_class_of", "Disease", "added")}
    assert store.log().where("version = 2").first().n_added == 1 and store.checkout(1).count() == 6


def test_pipeline_options(spark):
    m, l, _ = I.worked_example(spark)
    for opts in (I.Options(methods=("equal", "edit", "head"), strategy="identity"), I.Options(methods=("equal", "edit", "structural"), labels="keep", recheck=True, mode="external"), I.Options(methods=("equal",), detect="asserted", semantic_diff=True, top_k=2)):
        r = I.integrate(m, l, opts)
        assert r.additions.count() >= r.suggestions.count() > 0 and triples(m.axioms) <= triples(r.integrated.axioms)
    assert I.accept(r, m).axioms.count() > m.axioms.count()


def test_learning(spark):
    docs = spark.createDataFrame([(1, "en", "Widget is a gadget. Widget is a gadget.\nTower of stone"), (2, "en", "Widget is gadget"), (3, "de", "Widget is a gadget"), (4, "en", None), (5, "en", "Maria is the queen")], "doc_id int, lang string, text string")
    assert {tuple(r) for r in learn.subclass_patterns(docs, "en").collect()} == {("widget", "gadget", 2, 0.5)} and learn.subclass_patterns(docs).first().support == 3
    assert {r.x for r in learn.instance_patterns(docs).collect()} == {"maria"}
    assert {(r.x, r.link, r.y) for r in learn.relations(docs).collect()} == {("tower", "of", "stone")}
    with pytest.raises(ValueError):
        learn.concepts(docs, "other")
    assert learn.learn(docs, learn.LearnConfig(min_docs=1)).axioms.count() == 3


def test_learning_reads_every_language(spark):
    docs = spark.createDataFrame([(1, "Widget ist ein Objekt.", "de"), (2, "größe von häuser", "de"), (3, "maison est une chose", "fr"), (4, "flores con agua clara; flores con aguas", "es")], "doc_id bigint, text string, lang string")
    assert {(r.x, r.y) for r in learn.subclass_patterns(docs).collect()} == {("widget", "objekt"), ("maison", "chose")}
    assert {(r.x, r.link, r.y) for r in learn.relations(docs).collect()} == {("größe", "von", "häuser"), ("flores", "con", "aguas")}
    halves = learn.supports(docs.where("doc_id < 3")).unionByName(learn.supports(docs.where("doc_id >= 3")))
    assert triples(learn.from_supports(halves).axioms) == triples(learn.from_supports(learn.supports(docs)).axioms)


def test_continuous_integration_ends_as_one_batch(spark, tmp_path):
    from ontomerge.streaming import streams as S

    m, _, _ = I.worked_example(spark)
    docs = spark.createDataFrame([(i, f"scanner number{chr(97 + i)} of disease. dysfunction is a disease. disease is a dysfunction") for i in range(6)], "doc_id bigint, text string")
    folder = S.arrivals(docs, f"file://{tmp_path}/in", [F.col("doc_id") % 3 == k for k in range(3)])
    opts = I.Options(methods=("equal",), strategy="identity", preferred=("disease",))
    out = S.integrate_stream(spark, S.folder_stream(spark, folder), m, opts)
    whole = I.integrate(m, learn.from_supports(learn.supports(docs)), opts).ranked
    rows = lambda d: sorted(tuple(r) for r in d.select("rnk", "s", "p", "o", "score").collect())
    assert rows(out.where("batch = 2")) == rows(whole) and rows(out.where("batch = 0")) != rows(whole) and rows(whole)


def test_surveillance_with_state_is_the_batch_form(spark, tmp_path):
    from ontomerge.streaming import streams as S

    rng = random.Random(3)
    rows = [(h * 3600 + rng.randrange(3600), k) for h in range(60) for k in ("a", "b") for _ in range(rng.randrange(1, 4) + (30 if h % 20 == 19 else 0))]
    events = spark.createDataFrame(rows, "t bigint, event_type string").select(F.timestamp_seconds("t").alias("ts"), "event_type")
    late = spark.createDataFrame([(70 * 3600, "z")], "t bigint, event_type string").select(F.timestamp_seconds("t").alias("ts"), "event_type")
    hour = F.floor(F.unix_timestamp("ts") / 3600)
    folder = S.arrivals(events.unionByName(late), f"file://{tmp_path}/in", [hour.between(a, b) for a, b in ((0, 13), (14, 30), (31, 59), (60, 99))])
    got = S.drained(S.watched(S.folder_stream(spark, folder), 12, 2.0), "append", spark).drop("batch")
    counts = events.groupBy(F.date_trunc("hour", "ts").alias("hour"), "event_type").agg(F.count("*").alias("n"))
    want = S.outbreaks(counts, 12, 2.0)
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect())) and want.count() >= 4


def test_rings_of_every_place_against_brute_force():
    rng, stays = random.Random(7), repair.STAYS
    for _ in range(300):
        n = rng.randrange(1, 8)
        pairs = list({(rng.randrange(n), rng.randrange(n)) for _ in range(rng.randrange(18))})
        edges = [(a, b, stays if rng.random() < 0.3 else w) for w, (a, b) in enumerate(pairs, 1)]

        def leads(x, y, w, edges=edges):
            seen, todo = {x}, [x]
            while todo:
                more = {b for a, b, v in edges if a == todo[-1] and v >= w} - seen
                todo.pop()
                seen |= more
                todo += more
            return y in seen

        part, yes = repair.ringed(edges)
        assert yes == [leads(b, a, w) for a, b, w in edges]
        assert all((part[a] == part[b]) == leads(b, a, 0) for a, b, _ in edges)


def test_a_ring_of_thousands_is_not_closed(spark, monkeypatch):
    """Learned text: the pairs that such a ring connects are millions."""
    monkeypatch.setattr(repair.reason, "bottlenecks", lambda *a, **b: pytest.fail("a closure of all classes"))
    rows = [(f"c{i:04d}", "sub_class_of", f"c{(i + 1) % 3000:04d}", "learned", 0.5 + i / 10000) for i in range(3000)]
    onto = Ontology(spark.createDataFrame(rows, AXIOM), spark.createDataFrame([], ENTITY))
    out, log = repair.resolve(onto)
    assert out.axioms.count() == 2999 and [tuple(r) for r in log.select("key", "removed").collect()] == [("ring c0000", ["c0000 sub_class_of c0001"])]


def test_learning_reads_the_texts_once(spark, tmp_path):
    """What is learnt is stored: no step of an integration goes back to the documents."""
    path = f"file://{tmp_path}/docs"
    spark.createDataFrame([(1, "widget is a gadget. tower of stone")], "doc_id bigint, text string").write.parquet(path)
    got = learn.from_supports(learn.supports(spark.read.parquet(path)))
    for d in (got.axioms, got.entities):
        assert not any(str(tmp_path) in f for f in d.inputFiles())


def test_an_arriving_file_can_be_read_by_several_tasks(spark, tmp_path):
    import pyarrow.parquet as pq

    from ontomerge.streaming import streams as S

    texts = spark.range(60_000).select(F.col("id").alias("doc_id"), F.concat_ws(" ", *[F.sha2(F.concat("id", F.lit(str(k))), 512) for k in range(3)]).alias("text"))
    S.arrivals(texts, f"file://{tmp_path}/in", [F.lit(True)])
    (file,) = (tmp_path / "in").glob("*.parquet")
    assert pq.ParquetFile(file).metadata.num_row_groups > 1
