"""The store against a dict of dicts; layouts, views, baselines and costs."""

import random

import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from tracemart.catalogue import base, extensions, methods, workloads
from tracemart.functions import folds
from tracemart.operators import baselines, ingest
from tracemart.operators.store import Store
from tracemart.plans.pattern import Pattern, element_name, parse_element
from tracemart.plans.rewrite import View
from tracemart.plans.trail import Trail, maximal

NODES = "ABCDE"


@pytest.fixture(scope="module")
def traces():
    rng = random.Random(5)
    return {r: {f"{a}->{b}": rng.randint(1, 50) for a in NODES for b in NODES if a < b and rng.random() < 0.6} for r in range(1, 120)}


@pytest.fixture(scope="module")
def long(spark, traces):
    return spark.createDataFrame([(r, e, m) for r, t in traces.items() for e, m in t.items()], "rec_id long, elem string, m long")


@pytest.fixture(scope="module", params=[1000, 3])
def store(request, long):
    s = Store.build(long, "test", request.param)
    s.build_packed()
    return s


def ids(df):
    return sorted(r["rec_id"] for r in df.collect())


def having(traces, p):
    return sorted(r for r, t in traces.items() if all(element_name(e) in t for e in p.elements))


PATTERNS = ["A->B", "A->B->C", "{A->C, B->D, C->E}", "{A->B, A->C, B->D, C->D, D->E}"]


@pytest.mark.parametrize("text", PATTERNS)
def test_match(store, traces, text):
    p = Pattern.parse(text)
    got = {r["rec_id"]: r.asDict() for r in store.match(p).collect()}
    assert sorted(got) == having(traces, p)
    for r, row in got.items():
        assert {n: row[n] for n in p.names()} == {n: traces[r][n] for n in p.names()}
    assert ids(store.match_packed(p)) == having(traces, p)
    assert store.count_packed(p).first()[0] == store.match_count(p).first()[0] == len(got)


def test_empty_unknown_and_boolean(store, traces):
    a, b, c = (Pattern.parse(x) for x in ("A->B->C", "C->D", "D->E"))
    sa, sb, sc = (set(having(traces, x)) for x in (a, b, c))
    assert ids(store.match(Pattern())) == sorted(r for r, t in traces.items() if t)
    assert ids(store.match(Pattern.parse("A->Z"))) == []
    for expr, want in ((a & b, sa & sb), (a | b, sa | sb), (a - b, sa - sb), ((a | b) - c, (sa | sb) - sc), (a - Pattern.parse("A->Z"), sa), (a | Pattern.parse("A->Z"), sa)):
        assert ids(store.match_ids(expr)) == sorted(want)


def test_views_never_change_answers(store, traces):
    p = Pattern.parse(PATTERNS[3])
    t = maximal(p)
    views = [store.view(p.elements, number=1), store.view([("A", "B"), ("B", "D")], number=2), store.trail_view(Trail(("A", "B", "D")), folds.STDDEV, 3), store.trail_view(Trail(("C", "D", "E")), folds.SUM, 4), store.trail_view(Trail(("A", "B", "D", "E")), folds.MAX, 5)]
    s = store.materialize(views)
    assert ids(s.match(p, views=s.views)) == having(traces, p)
    assert s.bitmaps(p, s.views) == 1 and s.bitmaps(p) == 5
    for f in (folds.SUM, folds.MAX, folds.MIN, folds.COUNT, folds.AVG, folds.STDDEV):
        plain = {(r.rec_id, r.path): r.value for r in store.aggregate(p, f).collect()}
        seen = {(r.rec_id, r.path): r.value for r in s.aggregate(p, f, s.views).collect()}
        assert plain.keys() == seen.keys() == {(r, str(x)) for r in having(traces, p) for x in t}
        assert all(abs(plain[k] - seen[k]) < 1e-6 for k in plain)
    total = {(r.rec_id, r.path): r.value for r in store.aggregate(p, folds.SUM).collect()}
    assert all(v == sum(traces[r][element_name(e)] for e in Trail.parse(path).edges) for (r, path), v in total.items())
    assert s.columns(p, folds.SUM, s.views) < s.columns(p, folds.SUM)


def test_scans_read_only_what_a_query_needs(long):
    s = Store.build(long, "prune")
    p = Pattern.parse("A->B->C")
    s2 = s.materialize([s.view(p.elements, number=1)])
    assert extensions.read_columns(s.match_ids(p)) == sorted(["rec_id"] + [f"b_{s.id(e)}" for e in p.elements])
    assert extensions.read_columns(s2.match_ids(p, s2.views)) == ["b_v1", "rec_id"]
    assert "Exchange" not in s.match(p)._jdf.queryExecution().executedPlan().toString()


@pytest.mark.parametrize("text", PATTERNS)
def test_baselines(spark, long, traces, text, tmp_path):
    p = Pattern.parse(text)
    items, want = list(p.elements), having(traces, p)
    assert ids(baselines.triplet_join(long, items)) == want
    assert ids(baselines.triplet_division(long, items)) == want
    assert ids(baselines.adjacency_match(baselines.adjacency(long), items)) == want
    baselines.write_predicates(long, f"{tmp_path}/p")
    assert ids(baselines.predicate_match(baselines.predicate_tables(spark, f"{tmp_path}/p"), items)) == want


def test_the_worked_example(spark):
    s = methods.figure(spark)
    assert [tuple(r) for r in s.aggregate(Pattern.parse("A->C->E->F"), folds.SUM).collect()] == [(2, "[A,C,E,F]", 7)]
    v1 = View(1, "V", frozenset(parse_element(e) for e in ("A->B", "A->C", "C->E", "A->D")))
    p1 = s.trail_view(Trail(("E", "F", "G")), folds.SUM, 2)
    t = s.materialize([v1, p1])
    rows = {r["rec_id"]: r for r in t.part(0).join(t.family(0), "rec_id", "left").collect()}
    assert [bool(rows[k]["b_v1"]) for k in (1, 2, 3)] == [True, False, False]
    assert [rows[k]["m_v2_sum"] for k in (1, 2, 3)] == [None, 5, 4] and [bool(rows[k]["b_v2"]) for k in (1, 2, 3)] == [False, True, True]


def test_traversals_leave_no_cycle(spark):
    edges = [(1, a, b, 1) for a, b in ("AB", "BC", "CA", "AD", "DD", "CB")] + [(2, "X", "Y", 3)]
    df = spark.createDataFrame(edges, "rec_id long, src string, dst string, m long")
    for order in ("bfs", "dfs"):
        out = ingest.flatten_traversal(df, order).collect()
        assert len(out) == len(edges)
        ways = {}
        for r in out:
            ways.setdefault((r.rec_id, r.src, r.src_occ), []).append((r.rec_id, r.dst, r.dst_occ))

        def depth(n, above=()):
            assert n not in above
            return all(depth(x, (*above, n)) for x in ways.get(n, [])) or True

        assert all(depth(n) for n in list(ways))


def test_traversals_keep_self_hops(spark, data):
    hops = spark.createDataFrame([(7, "X", "X", 5), (7, "X", "A", 2), (8, "Y", "Y", 4)], "rec_id long, src string, dst string, m long")
    want = [(7, "X", 1, "A", 1, 2), (7, "X", 1, "X", 2, 5), (8, "Y", 1, "Y", 2, 4)]
    e = [(r.rec_id, *r.elem.split("->"), r.m) for r in base.long_rows(spark, data, "C", False).collect()]
    assert any(a == b for _, a, b, _ in e)
    for order in ("bfs", "dfs"):
        assert sorted(tuple(r) for r in ingest.flatten_traversal(hops, order).collect()) == want
        out = entry.queries()[f"m_flatten_{order}"](spark, data).collect()
        assert sorted((r.rec_id, r.src, r.dst, r.m) for r in out) == sorted(e)
        assert all(r.src_occ != r.dst_occ for r in out if r.src == r.dst)
        assert len({(r.rec_id, r.src, r.src_occ, r.dst, r.dst_occ) for r in out}) == len(out)


def long_trace(monkeypatch, spark):
    """One trace of 13 hops with long node names between 9 and 6, in place of S."""
    nodes = ["9", *(f"node{i}" for i in range(12)), "6"]
    hops = [(1, i + 1, a, b) for i, (a, b) in enumerate(zip(nodes, nodes[1:]))]
    df = spark.createDataFrame(hops, "rec_id long, pos long, src string, dst string")
    monkeypatch.setattr(extensions, "edges", lambda *_: df)
    return ">".join(nodes)


def test_paths_of_any_length(spark, monkeypatch):
    path = long_trace(monkeypatch, spark)
    q = entry.queries()
    assert [tuple(r) for r in q["rec_paths"](spark, "").collect()] == [(1, path)]
    assert [tuple(r) for r in q["udtf_paths"](spark, "").collect()] == [(1, path, 13)]


def test_region_runs_of_any_length(spark, monkeypatch):
    nodes = ["9", *(f"in{i}" for i in range(8)), "11"]
    hops = [(1, i + 1, a, b, 5) for i, (a, b) in enumerate(zip(nodes, nodes[1:]))]
    df = spark.createDataFrame(hops, "rec_id long, pos long, src string, dst string, cents long").withColumn("days", F.lit(1).cast("long"))
    groups = spark.createDataFrame([(n, "EUROPE") for n in nodes[1:-1]], "node string, grp string")
    monkeypatch.setattr(methods, "edges", lambda *_: df)
    monkeypatch.setattr(methods, "regions", lambda *_: groups)
    assert [tuple(r) for r in entry.queries()["m_via_region"](spark, "").collect()] == [(1, 9, ">".join(nodes), 45)]


def test_empty_store(spark):
    s = Store.build(spark.createDataFrame([], "rec_id long, elem string, m long"), "none")
    assert s.match(Pattern.parse("A->B")).count() == 0 and s.match(Pattern()).count() == 0


def test_shapes_of_the_experiments():
    """What the experiments report: fewer candidates with support, fewer bits with budget, more gain under Zipf."""
    w = workloads.workload()
    from tracemart.plans import candidates

    counts = [len(candidates.presence(workloads.items_of(w), k)) for k in (1, 2, 3)]
    assert counts[0] > counts[1] >= counts[2]
    bits = [b for _, _, b in workloads.presence_costs(w, (0, 25, 50, 100), stop_on_atomic=False)]
    cols = [c for _, _, c in workloads.trail_costs(w, (0, 50, 100), stop_on_atomic=False)]
    assert bits == sorted(bits, reverse=True) and cols == sorted(cols, reverse=True)
    z = workloads.workload("zipf")
    zb = [b for _, _, b in workloads.presence_costs(z, (0, 25), stop_on_atomic=False)]
    assert zb[1] / zb[0] < bits[1] / bits[0]


# ---------------------------------------------------------------- storage
def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_parts_and_families_join_without_an_exchange(spark, long):
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        s = Store.build(long, "co-located", 3)
        p = Pattern.parse(PATTERNS[3])
        assert len(s._need(p.elements)) >= 2 and "Exchange" not in plan(s.match(p))
        v = s.materialize([s.view(p.elements, number=1)])
        both = v.match(p, views=v.views)
        assert "Exchange" not in plan(both) and extensions.read_columns(v.match_ids(p, v.views)) == ["b_v1", "rec_id"]
        assert "Exchange" not in plan(v.match_ids(p - Pattern.parse("A->E"), v.views))
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")


def test_a_view_writes_its_own_columns_only(spark):
    s = workloads.walk_store(spark, 300)
    before, parts = s.bytes(), {t: spark.table(t).inputFiles() for t in s.parts}
    v = workloads.with_views(spark, 20, 300)
    after = v.bytes()
    assert v.parts == s.parts and {t: spark.table(t).inputFiles() for t in v.parts} == parts
    assert after["parts"] == before["parts"] and 0 < after["views"] - before["views"] < 0.1 * before["parts"]
    assert all(set(spark.table(f).columns) <= {"rec_id", *(x.bit for x in v.views), *(x.column("sum") for x in v.views)} for f in v.families)


def test_growth_extends_the_store(spark, long, traces):
    old, new = long.where("rec_id <= 60"), long.where("rec_id > 60")
    extra = spark.createDataFrame([(200, "A->Z", 7), (200, "A->B", None), (201, "Z->B", None)], "rec_id long, elem string, m long")
    s = Store.build(old, "grown", 4)
    p, t = Pattern.parse("A->B->C"), Trail(("A", "B", "C"))
    s = s.materialize([s.view(p.elements, number=1), s.trail_view(t, folds.SUM, 2)])
    files = {f for x in s.parts for f in spark.table(x).inputFiles()}
    s.grow(new.union(extra))
    assert files <= {f for x in s.parts for f in spark.table(x).inputFiles()} and max(x.part for x in s.elements.values()) == len(s.parts) - 1
    assert ids(s.match(p)) == ids(s.match(p, views=s.views)) == having(traces, p)
    want = {r: sum(traces[r][element_name(e)] for e in t.edges) for r in having(traces, p)}
    assert {r.rec_id: r.value for r in s.aggregate(p, folds.SUM, s.views).collect()} == want == {r.rec_id: r.value for r in s.aggregate(p, folds.SUM).collect()}
    assert ids(s.match(Pattern.parse("A->Z"))) == [200] and s.match(Pattern.parse("Z->B")).collect()[0].asDict() == {"rec_id": 201, "Z->B": None}
    assert ids(s.match(Pattern())) == sorted([*(r for r, x in traces.items() if x), 200, 201])
    with pytest.raises(ValueError, match="already"):
        s.grow(new)
    s.drop()


def test_clusters_change_no_answer(long, traces):
    p = Pattern.parse(PATTERNS[3])
    for cluster in ("name", "frequency", [p]):
        s = Store.build(long, "cluster", 5, cluster)
        assert ids(s.match(p)) == having(traces, p)
    assert {s.elements[e].part for e in p.elements} == {0}


# ---------------------------------------------------------------- odd input
ODD = [(1, "A->B", 1, "x"), (1, "A->B", 5, "x"), (1, "A->B", 5, "y"), (1, "B->C", None, None), (2, "A->B", None, "x"), (2, "B->C", 4, "x"), (3, "A->B", None, "x"), (3, "B->C", None, "x"), (None, "A->B", 9, "x"), (4, None, 9, "x"), (5, "[Q]", None, "x"), (6, "A->B", 2, None), (6, "B->C", 3, None)]


@pytest.mark.parametrize("views", [False, True])
def test_nulls_and_repeated_rows(spark, views):
    df = spark.createDataFrame(ODD, "rec_id long, elem string, m long, elem_id string").withColumn("b_1", F.lit(1))
    s = Store.build(df, "odd")
    p = Pattern.parse("A->B->C")
    assert ids(s.match(Pattern.parse("A->B"))) == [1, 2, 3, 6] and ids(s.match(Pattern())) == [1, 2, 3, 5, 6]
    assert {r.rec_id: (r["A->B"], r["B->C"]) for r in s.match(p).collect()} == {1: (11, None), 2: (None, 4), 3: (None, None), 6: (2, 3)}
    assert s.column(("Q",)) is None and s.match(Pattern.parse("[Q]")).collect()[0].asDict() == {"rec_id": 5, "[Q]": None}
    want = {"SUM": {1: 11, 2: 4, 3: None, 6: 5}, "MAX": {1: 11, 2: 4, 3: None, 6: 3}, "MIN": {1: 11, 2: 4, 3: None, 6: 2}, "COUNT": {1: 1, 2: 1, 3: 0, 6: 2}, "AVG": {1: 11.0, 2: 4.0, 3: None, 6: 2.5}, "VAR": {1: 0.0, 2: 0.0, 3: None, 6: 0.25}, "STDDEV": {1: 0.0, 2: 0.0, 3: None, 6: 0.5}}
    for name, w in want.items():
        f = folds.FOLDS[name]
        v = s.materialize([s.trail_view(maximal(p)[0], f, 1)]) if views else s
        assert {r.rec_id: r.value for r in v.aggregate(p, f, v.views).collect()} == w, name
        if views and f.stored:
            assert len(v._fold(maximal(p)[0], f, v.views, False, "m")[1]) == 1
    assert [tuple(r) for r in s.answers([p, Pattern.parse("A->Z")]).orderBy("query_id").collect()] == [(0, 4, 20), (1, 0, 0)]
    assert [tuple(r) for r in s.answers([p], totals=None).collect()] == [(0, 4)]


@pytest.mark.parametrize("name", ["A->B->C", "[x", "A->", "->", "", "[[x]", "plain"])
def test_odd_names_are_refused(spark, name):
    with pytest.raises(ValueError, match="no element name"):
        Store.build(spark.createDataFrame([(1, name, 1)], "rec_id long, elem string, m long"), "names")


@pytest.mark.parametrize("kind, keys", [("long", [-5, 3, 40_000]), ("long", [0, 7, 2**60]), ("string", ["a/1", "b", ""]), ("int", [0, 1, 32768])])
def test_packed_ids_of_any_kind(spark, kind, keys):
    rows = [(k, e, 1) for i, k in enumerate(keys) for e in ("A->B", "B->C")[: 1 + (i > 0)]]
    s = Store.build(spark.createDataFrame(rows, f"rec_id {kind}, elem string, m long"), "packed")
    s.build_packed()
    for text, want in (("A->B", keys), ("A->B->C", keys[1:])):
        p = Pattern.parse(text)
        assert ids(s.match_packed(p)) == sorted(want) == ids(s.match(p)) and s.count_packed(p).first()[0] == len(want)


def test_a_cluster_needs_a_shared_folder():
    from types import SimpleNamespace

    from tracemart.operators.store import work_dir

    context = SimpleNamespace(master="yarn", getCheckpointDir=lambda: None)
    with pytest.raises(ValueError, match="spark.checkpoint.dir"):
        work_dir(SimpleNamespace(conf=SimpleNamespace(get=lambda k, d=None: d), sparkContext=context))


def test_odd_visits_and_hops(spark):
    visits = spark.createDataFrame([(1, "A", 1, 5, 2), (1, None, 2, 6, 2), (1, "B", 3, None, 1), (None, "A", 1, 1, 1), (2, "C", 1, 1, None), (3, "A", 1, 2, 1), (3, "A", 1, 2, 1)], "rec_id long, node string, at int, cents long, qty long").withColumn("day", F.lit(None).cast("date")).withColumn("pos", F.lit("x")).withColumn("occ", F.lit("y"))
    hops = ingest.from_visits(visits)
    assert sorted((r.rec_id, r.src, r.src_occ, r.dst, r.dst_occ, r.cents) for r in hops.collect()) == [(1, "A", 1, "B", 1, None), (3, "A", 1, "A", 2, 2)]
    assert ingest.from_visits(visits.limit(0)).count() == 0
    assert sorted((r.rec_id, r.elem, r.m) for r in ingest.node_elements(visits).collect() if r.rec_id != 3) == [(1, "[A#1]", 2), (1, "[B#1]", 1), (2, "[C#1]", None)]
    groups = spark.createDataFrame([("A", "g"), ("B", "g"), ("C", None)], "node string, grp string")
    from tracemart.operators import regions

    assert sorted(tuple(r) for r in regions.region_elements(hops, groups).collect()) == [(1, "[g]", None), (3, "[g]", 2)]
    assert sorted((r.rec_id, r.src, r.dst, r.cents, r.hops) for r in ingest.zoom_out(hops, groups).collect()) == [(1, "g", "g", None, 1), (3, "g", "g", 2, 1)]
    assert regions.runs_through(hops, hops["src"] == "A", hops["dst"] == "A", hops["dst"] == "B").count() == 0
    units = spark.createDataFrame([(1, 9), (3, 9), (3, 9), (1, None)], "rec_id long, unit_id long")
    assert sorted(tuple(r) for r in regions.unit_elements(ingest.edge_elements(hops, False), units).collect()) == [(9, "A->A", 2), (9, "A->B", None)]


def test_odd_rows_of_the_baselines(spark):
    rows = spark.createDataFrame([(1, "A->B", 1), (1, "B->C", None), (2, "A->B", 3), (None, "A->B", 1), (3, None, 1)], "rec_id long, elem string, m long")
    p = Pattern.parse("A->B->C")
    for got in (baselines.triplet_join(rows, list(p.elements)), baselines.triplet_division(rows.where("rec_id IS NOT NULL"), list(p.elements))):
        assert [(r.rec_id, r["A->B"], r["B->C"]) for r in got.collect()] == [(1, 1, None)]
    assert [tuple(r) for r in baselines.adjacency_answers(baselines.adjacency_map(rows), [p, Pattern.parse("A->B")]).orderBy("query_id").collect()][0] == (0, 1, 1)
    assert baselines.division_answers(rows.limit(0), [p]).collect()[0].asDict() == {"query_id": 0, "matches": 0, "total": 0}
    from tracemart.operators import fragments

    assert fragments.mine(rows.limit(0), 1) == {} and fragments.mine(rows, 1, 2) == {frozenset(["A->B"]): 2, frozenset(["B->C"]): 1, frozenset(["A->B", "B->C"]): 1}
    with pytest.raises(ValueError, match="raise min_sup"):
        fragments.mine(rows, 1, 2, limit=1)


def test_a_workload_scans_each_part_once(long, traces):
    patterns = [Pattern.parse(p) for p in ("A->B->C->E", "A->C->E", "{A->B, B->D, C->E}", "{A->D, B->C, D->E}", "{A->B, A->C}", "A->Z")]
    for files in (False, True):
        s = Store.build(long, "once", 3, "frequency", buckets=2, unique=True, files=files)
        got = s.answers(patterns)
        plan = got._jdf.queryExecution().optimizedPlan().toString()
        single = sum(len({s.elements[e].part for e in p.elements}) == 1 for p in patterns[:5])
        assert plan.count("Relation ") <= len(s.parts) + single and s.part(0).columns[0] == "rec_id"
        wanted = []
        for k, p in enumerate(patterns):
            hit = [t for t in traces.values() if all(element_name(e) in t for e in p.elements)]
            wanted.append((k, len(hit), sum(t[element_name(e)] for t in hit for e in p.elements)))
        assert [tuple(r) for r in got.orderBy("query_id").collect()] == wanted
        assert "Exchange hashpartitioning" not in s.match(patterns[0])._jdf.queryExecution().executedPlan().toString()
        assert ids(s.match(patterns[0])) == [r for r, t in traces.items() if all(element_name(e) in t for e in patterns[0].elements)]


def test_frequent_pairs_are_those_of_all_pairs(spark, tmp_path, monkeypatch):
    rng = random.Random(3)
    texts = [" ".join(rng.choice("ab[>cdEF") * rng.randint(1, 2) for _ in range(rng.randint(0, 30))) + rng.choice(["", "\n", "\n\nx "]) for _ in range(300)]
    rows = [(i, t) for i, t in enumerate(texts)] + [(7, texts[7]), (None, "a b a"), (400, None), (401, "")]
    spark.createDataFrame([(i, t, "en", "s", 0) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{tmp_path}/documents.parquet")
    monkeypatch.setattr(workloads, "_TEXT_BYTES", 500)
    monkeypatch.setattr(workloads, "DOMAINS", (5, 40))
    for most in (200_000, 1):
        monkeypatch.setattr(workloads, "MOST_CANDIDATES", most)
        monkeypatch.setattr(base, "_kept", {})
        pairs = workloads.word_pairs(spark, str(tmp_path)).collect()
        n = {}
        for r in pairs:
            n[r["elem"]] = n.get(r["elem"], 0) + 1
        rank = {e: k + 1 for k, e in enumerate(sorted(n, key=lambda e: (-n[e], e))[:40])}
        wanted = {(r["rec_id"], r["elem"], r["m"], rank[r["elem"]]) for r in pairs if r["elem"] in rank}
        assert {tuple(r) for r in workloads.domain_cells(spark, str(tmp_path)).collect()} == wanted
