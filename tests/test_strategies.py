import datetime
import random

import pytest
from pyspark.sql import functions as F

from tests.helpers import value
from walklog.operators import allpairs, baselines, nary
from walklog.operators.stats import RunStats, compare_sets, predict_linear, predict_nary, predict_regular, predict_same_generation
from walklog.operators.walk import seeds_of
from walklog.plans.expr import Rel
from walklog.sources.catalog import BaseRelation, Catalog
from walklog.streaming.streams import IncrementalReach, available_now, event_windows, stream_arcs


def frame(spark, pairs):
    return spark.createDataFrame(sorted(pairs), "src long, dst long").coalesce(1)


def pairs_of(df):
    return {(r["src"], r["dst"]) for r in df.collect()}


def test_whole_relations(spark):
    rng = random.Random(8)
    e = {(rng.randrange(7), rng.randrange(7)) for _ in range(9)}
    catalog = Catalog({"e": BaseRelation(frame(spark, e))})
    expr = Rel("e") * Rel("e").star
    want = value(expr, {"e": e}, set(range(7)))
    domain = seeds_of(spark, list(range(7)))
    for mode in ("per_source", "condensed"):
        assert pairs_of(allpairs.all_pairs(spark, expr, catalog, domain, mode)) == want
    comps = {r["node"]: r["comp"] for r in allpairs.strong_components(frame(spark, e)).collect()}
    star = value(Rel("e").star, {"e": e}, set(range(7)))
    for x in comps:
        assert comps[x] == min(y for y in comps if (x, y) in star and (y, x) in star)


def test_strategies_agree(spark):
    climb = {(k, k // 2) for k in range(2, 16)}
    base, back = {(k, k) for k in range(16)}, {(b, a) for a, b in climb}
    want = baselines.brute_force(base, climb, back, {9})
    assert want == set(range(8, 16))
    form = baselines.Form(frame(spark, base), frame(spark, climb), frame(spark, back))
    for name, f in baselines.METHODS.items():
        stats = RunStats(detail=True)
        if name == "push_selection":
            continue
        assert {r["term"] for r in f(form, seeds_of(spark, [9]), stats).collect()} == want, name
        assert stats.facts and stats.firings and stats.nodes and not stats.partial, name
        asked = {k for k in (9, 4, 2, 1, 0)}
        if name in ("counting", "magic_sets", "level_by_level", "query_subquery_recursive"):  # facts of the seed's ancestors only
            ups, rets = {(a, b) for a, b in climb if a in asked}, {(a, b) for a, b in back}
            assert stats.facts <= len(asked) + len(ups) + len(rets), name
    bag = baselines.top_down_bag(form, seeds_of(spark, [9]), 5)
    assert {r["term"] for r in bag.collect()} == want and bag.count() > len(want)
    assert {r["term"] for r in baselines.recursive_sql(spark, form, seeds_of(spark, [9])).collect()} == want
    ring = baselines.Form(frame(spark, {(0, 9)}), frame(spark, {(0, 1), (1, 0)}), frame(spark, {(9, 9)}))
    for f in (baselines.counting, baselines.level_by_level, baselines.generalized_counting, baselines.top_down_bag, baselines.static_product_graph):
        with pytest.raises(ValueError):
            f(ring, seeds_of(spark, [0]))
    stats = RunStats()
    assert {r["term"] for r in baselines.counting(ring, seeds_of(spark, [0]), stats, cap=3).collect()} == {9} and stats.partial
    # two recursive rules: a way up by one comes down by the same
    rules = [(frame(spark, {(1, 2), (2, 3)}), frame(spark, {(8, 9), (9, 10)})), (frame(spark, {(1, 3)}), frame(spark, {(8, 20)}))]
    two = baselines.Form(frame(spark, {(3, 8)}), None, None)
    assert {r["term"] for r in baselines.generalized_counting(two, seeds_of(spark, [1]), RunStats(detail=True), rules=rules).collect()} == {10, 20}
    with pytest.raises(ValueError):
        baselines.push_selection(form, seeds_of(spark, [9]))


def legs(spark, rows):
    df = spark.createDataFrame(rows, "a int, d int, b int, t int").coalesce(1)
    end = lambda p, t: F.struct(F.col(p).alias("place"), F.col(t).alias("time"))
    return df.select(end("a", "d").alias("head"), end("b", "t").alias("tail")).distinct()


def test_relays_agree(spark):
    rng = random.Random(1)
    rows = [(rng.randrange(4), d := rng.randrange(40), rng.randrange(4), d + 1 + rng.randrange(6)) for _ in range(40)]
    want, todo = set(), {(b, t) for a, d, b, t in rows if (a, d) == rows[0][:2]}
    while todo:
        want |= todo
        todo = {(b, t) for p, s in todo for a, d, b, t in rows if a == p and d > s} - want
    heads = spark.createDataFrame([(rows[0][:2],)], "term struct<place:int,time:int>")
    for mode in ("view", "watermark", "aligned", "per_tail"):
        stats = RunStats()
        assert {tuple(r["term"]) for r in nary.relay(spark, legs(spark, rows), heads, mode, stats).collect()} == want, mode


def test_relays_by_earliest_arrivals(spark):
    """All relays, and those of an odd number of legs, against the walk over views; heads that nothing follows stay."""
    rng = random.Random(21)
    rows = {(rng.randrange(6), t := rng.randrange(60), rng.randrange(6), t + rng.randrange(1, 9)) for _ in range(70)} | {(9, 1, 9, 2), (8, 50, 7, 70)}
    follows = lambda r, s: r[2] == s[0] and r[3] < s[1]
    now, by_legs = {(*r[:2], *r) for r in rows}, []
    while now:
        by_legs.append({(*r[:2], *r[4:]) for r in now})
        now = {(*r[:2], *s) for r in now for s in rows if follows(r[2:], s)}
    s = legs(spark, sorted(rows))
    heads = s.select(F.col("head").alias("term"), "head").distinct()
    for odd, want in ((False, by_legs), (True, by_legs[::2])):
        got = [(*r["head"], *r["term"]) for r in nary.relay_earliest(s, heads, odd).collect()]
        assert len(got) == len(set(got)) and set(got) == set().union(*want), odd
    assert len(by_legs) > 3 and set().union(*by_legs) != set().union(*by_legs[::2])
    alone = nary.relay_earliest(s, heads.where("head.place = 9").select("term"))
    assert [tuple(r["term"]) for r in alone.collect()] == [(9, 2)]
    assert nary.relay_earliest(s, heads.where("head.place = 77")).count() == 0


def test_vectors_linear_and_refusals(spark):
    rng = random.Random(4)
    rows = [(rng.randrange(3), d := rng.randrange(12), rng.randrange(3), d + 1 + rng.randrange(3)) for _ in range(14)]
    p = set(rows)
    while True:
        more = p | {(a, d, b2, t2) for a, d, b, t in rows for a1, d1, b1, t1 in p if a1 == b and d1 > t for a2, d2, b2, t2 in rows if a2 == b1 and d2 > t1}
        if more == p:
            break
        p = more
    later = lambda t, h: (t["place"] == h["place"]) & (t["time"] < h["time"])
    s = legs(spark, rows)
    heads = s.select(F.col("head").alias("term"), F.col("head")).distinct()
    got = nary.nary_linear(spark, nary.NaryLinear(s, s, s, nary.equal, later, later), heads)
    assert {(*r["head"], *r["term"]) for r in got.collect()} == p
    assert nary.check_exit_predicate(frame(spark, {(1, 1), (2, 2)})) and not nary.check_exit_predicate(frame(spark, {(1, 2)}))
    trap = nary.NaryRegular(s, s, nary.equal, later, frame(spark, {(1, 2)}))
    with pytest.raises(ValueError):
        nary.nary_regular(spark, trap, heads)
    # entry, step and exit as chains of addresses give the same
    few = legs(spark, rows[:7])
    ask = few.select(F.col("head").alias("term"), F.col("head")).distinct()
    own = nary.NaryLinear(few, few, few, nary.equal, later, later)
    both = [{(*r["head"], *r["term"]) for r in nary.nary_linear(spark, own, ask, access=a).collect()} for a in ("views", "addresses")]
    assert both[0] == both[1]
    flat = nary.NaryRegular(legs(spark, rows[2:9]), few, nary.equal, later)  # r0 and r1 differ
    both = [{(*r["head"], *r["term"]) for r in nary.nary_regular(spark, flat, ask, access=a).collect()} for a in ("views", "addresses")]
    assert both[0] == both[1]
    assert [r["addr"] for r in nary.addressed(few).orderBy("head", "tail").collect()] == list(range(few.count()))


def test_rules_become_specs(spark):
    # the transitive flights: a comparison links the first atom's end with the call's beginning
    regular = nary.normalise_nary((["S", "DT"], ["D", "AT"]), [("flight", ["S", "DT"], ["D1", "AT1"]), ("p", ["D1", "DT1"], ["D", "AT"])], [("AT1", "<", "DT1")])
    assert regular.between("r1.tail", "p.head") == [(0, "=", 0), (1, "<", 1)] and regular.between("x", "r1.head") == [(0, "=", 0), (1, "=", 1)]
    rng = random.Random(9)
    rows = [(rng.randrange(4), d := rng.randrange(20), rng.randrange(4), d + 1 + rng.randrange(4)) for _ in range(25)]
    table = nary.packed(spark.createDataFrame(rows, "a int, d int, b int, t int"), ["a", "d"], ["b", "t"])
    spec = nary.spec_of(regular, {"flight": table}, table)
    heads = table.select(F.col("head").alias("term"), F.col("head")).distinct()
    want = set(rows)
    while True:
        more = want | {(a, d, b2, t2) for a, d, b, t in rows for a1, d1, b2, t2 in want if a1 == b and d1 > t}
        if more == want:
            break
        want = more
    got = nary.nary_regular(spark, spec, heads)
    assert {(*r["head"], *r["term"]) for r in got.collect()} == want
    linear = nary.normalise_nary((["X"], ["Y"]), [("up", ["X"], ["A"]), ("p", ["A"], ["B"]), ("down", ["B"], ["Y"])])
    assert linear.atoms == ("up", "p", "down") and linear.between("p.tail", "r2.head") == [(0, "=", 0)]
    for body, compare in (
        ([("p", ["A"], ["C"]), ("p", ["C"], ["B"])], []),
        ([("r", ["A"], ["C"]), ("p", ["C"], ["A"])], []),  # a variable of the head's first vector comes back at the end
        ([("r", ["A"], ["C"]), ("p", ["C"], ["B"])], [("A", "<", "B")]),
    ):
        with pytest.raises(ValueError):
            nary.normalise_nary((["A"], ["B"]), body, compare)


def test_measures(spark):
    assert predict_regular(8) == 24 and predict_linear(2, 4) == 24 and predict_nary(4, 8) == 24
    assert predict_same_generation({0: 2, 1: 2}, 2, 2) == 12
    a, b = frame(spark, {(1, 2), (2, 3)}), frame(spark, {(1, 2)})
    assert compare_sets(a, b) == (1, 0)


def test_streams(spark, tmp_path):
    arcs = [{(1, 2), (3, 4)}, {(2, 3)}, {(4, 1), (9, 8)}]
    walk = IncrementalReach(seeds_of(spark, [1]), str(tmp_path / "reach"))
    for i, batch in enumerate(arcs):
        frame(spark, batch).write.mode("append").parquet(str(tmp_path / "arcs"))
        if i < 2:
            available_now(stream_arcs(spark, str(tmp_path / "arcs"), "src long, dst long"), walk.batch, str(tmp_path / "ck"))
    available_now(stream_arcs(spark, str(tmp_path / "arcs"), "src long, dst long"), walk.batch, str(tmp_path / "ck"))
    assert {r["term"] for r in walk.reached().collect()} == {1, 2, 3, 4}
    rows = [(k, f"2024-01-0{1 + k % 3} 0{k % 9}:00:00", k % 2, "view" if k % 3 else "buy", 1.0) for k in range(20)]
    ev = spark.createDataFrame(rows, "event_id long, ts string, user_id long, event_type string, value double").withColumn("ts", F.to_timestamp("ts"))
    ev.coalesce(1).write.parquet(str(tmp_path / "ev"))
    got = []
    stream = stream_arcs(spark, str(tmp_path / "ev"), "event_id long, ts timestamp, user_id long, event_type string, value double")
    available_now(event_windows(stream, "tumbling", "1 day", None, "1 hour"), lambda df, n: got.extend(tuple(r) for r in df.collect()), str(tmp_path / "ck2"), "update")
    assert sorted(got) == sorted(tuple(r) for r in event_windows(ev, "tumbling").collect())


def test_whole_forms_read_every_line(spark, tmp_path):
    import __spark_entry__ as e

    rng, sf = random.Random(12), str(tmp_path)
    day = lambda n: datetime.datetime(1995, 1, 1) + datetime.timedelta(n)
    orders = [(k, k % 4, day(3 * k)) for k in range(8)]
    lines = [(rng.randrange(8), rng.randrange(6), rng.randrange(3)) for _ in range(14)]
    lines = [(o, p, s, float(1 + 49 * (i == 0)), 0.1 * (i == 0), day(3 * o + rng.randrange(1, 9))) for i, (o, p, s) in enumerate(lines)]
    for name, rows, schema in (
        ("supplier", [(k, k) for k in range(3)], "s_suppkey long, s_nationkey int"),
        ("customer", [(k, (k + 1) % 3) for k in range(4)], "c_custkey long, c_nationkey int"),
        ("orders", orders, "o_orderkey long, o_custkey long, o_orderdate timestamp_ntz"),
        ("lineitem", lines, "l_orderkey long, l_partkey long, l_suppkey long, l_quantity double, l_discount double, l_shipdate timestamp_ntz"),
    ):
        spark.createDataFrame(rows, schema).coalesce(1).write.parquet(f"{sf}/{name}.parquet")
    rows_of = lambda name: {tuple(r) for r in e.queries()[name](spark, sf).collect()}
    nation = lambda o: (orders[o][1] + 1) % 3

    supplied = {(p, s) for _, p, s, *_ in lines}
    parts = {min(p for p, _ in supplied)}
    for _ in lines:
        parts |= {b for a, s in supplied if a in parts for b, t in supplied if t == s}
    assert rows_of("w3_co_supplied_whole") == rows_of("b_push_selection_whole") == {(p,) for p in parts}
    own = {s for o, _, s, *_ in lines if orders[o][1] == 0}
    assert rows_of("w5_shared_supplier_nation_whole") == {(orders[o][1],) for o, _, s, *_ in lines if s in own}

    g = {(s, nation(o)) for o, _, s, *_ in lines}
    twice = {(a, d) for a, b in g for c, d in g if b == c}
    assert rows_of("s_compose_whole") == rows_of("s_write_bucketed_whole") == twice
    assert rows_of("s_inverse_whole") == {(b, a) for a, b in g} and rows_of("s_union_whole") == g | {(b, a) for a, b in g}
    assert rows_of("s_star_whole") == {(a, b) for a, b in value(Rel("g").star, {"g": g}, {0, 1, 2}) if a in {x for x, _ in g}}

    legs_ = {(s, orders[o][2], nation(o), at) for o, _, s, _, _, at in lines}
    follows = lambda a, b: a[2] == b[0] and a[3] < b[1]
    relays = legs_
    for _ in legs_:
        relays = relays | {(*r[:2], *s[2:]) for r in relays for s in legs_ if follows(r, s)}
    assert rows_of("w9_all_relays_whole") == relays
    p = legs_
    for _ in legs_:
        p = p | {(*a[:2], *b[2:]) for a in legs_ for m in p if follows(a, m) for b in legs_ if follows(m, b)}
    assert rows_of("w10_out_and_back_whole") == {r for r in p if r[1] < day(31)}
    assert len(relays) > len(legs_) > 1 == len(rows_of("w9_all_relays"))


def test_bottom_up_pairs_are_kept_by_classes(spark):
    """All pairs are derived and counted, those of terms that lead to the same terms are stored once."""
    star = {(i, 0) for i in range(1, 61)}
    form = baselines.Form(frame(spark, {(i, i) for i in range(61)}), frame(spark, star), frame(spark, {(b, a) for a, b in star}))
    stats = RunStats(detail=True)
    every = baselines._fixpoint(form, form.base, stats)
    assert every.count() == 1 + 60 * 60 == stats.nodes and every.held.count() == 61
    assert stats.firings == 61 + 60 * 60 and stats.facts == 61 + 60 + 60  # the base, then every two climbs; no return starts below
    stats = RunStats(detail=True)
    assert {r["term"] for r in baselines.reverse_counting(form, seeds_of(spark, [1]), stats).collect()} == set(range(1, 61))
    assert stats.nodes == 61 + 60 + 60 + (1 + 60 * 60)  # up: all, then their parents; down: the root of all, then all pairs


def test_bottom_up_counters_are_those_of_pairs(spark):
    rng = random.Random(8)
    base, climb, back = ({(rng.randrange(9), rng.randrange(9)) for _ in range(11)} for _ in range(3))
    join = lambda p, b: [(x, z) for x, y in p for w, z in b if w == y]
    made = lambda p: join([(x, z) for x, y in climb for w, z in p if w == y], back)
    every, delta, fired = set(base), set(base), len(base)
    while delta:
        new = made(delta)
        fired += len(new)
        delta = set(new) - every
        every |= delta
    now, again = set(base), 0
    while True:
        new = [*base, *made(now)]
        again += len(new)
        if set(new) == now:
            break
        now = set(new)
    form = baselines.Form(frame(spark, base), frame(spark, climb), frame(spark, back))
    stats = RunStats(detail=True)
    pairs = baselines._fixpoint(form, form.base, stats)
    assert {(r["src"], r["dst"]) for r in pairs.member.join(pairs.held, "cls").collect()} == every == now
    assert (stats.firings, stats.nodes) == (fired, len(every))
    stats = RunStats(detail=True)
    baselines.naive(form, seeds_of(spark, [0]), stats)
    assert (stats.firings, stats.nodes) == (again, len(now))


def test_base_facts_of_their_own_do_not_split_shared_sets(spark, monkeypatch):
    """All leaves of a star lead to all leaves, each knows itself before: no set of all others is written for each of them."""
    star, sizes, fire = {(i, 0) for i in range(1, 61)}, [], baselines.sharing.fire
    form = baselines.Form(frame(spark, {(i, i) for i in range(61)}), frame(spark, star), frame(spark, {(b, a) for a, b in star}))
    monkeypatch.setattr(baselines.sharing, "fire", lambda climb, now, back, *more: sizes.append(now.held.count()) or fire(climb, now, back, *more))
    stats = RunStats(detail=True)
    assert baselines._fixpoint(form, form.base, stats).count() == 1 + 60 * 60 == stats.nodes and stats.firings == 61 + 60 * 60
    stats = RunStats(detail=True)
    assert {r["term"] for r in baselines.naive(form, seeds_of(spark, [1]), stats).collect()} == set(range(1, 61))
    assert (stats.nodes, stats.firings) == (1 + 60 * 60, 2 * (61 + 60 * 60)) and max(sizes) <= 61 + 60


def test_own_base_facts_that_rules_give_do_not_name_sets(spark, monkeypatch):
    """A tree whose base is the identity: every set of a naive run holds its own term after the first round."""
    climb, sizes, fire = {(k, k // 3) for k in range(1, 81)}, [], baselines.sharing.fire
    form = baselines.Form(frame(spark, {(k, k) for k in range(81)}), frame(spark, climb), frame(spark, {(b, a) for a, b in climb}))
    monkeypatch.setattr(baselines.sharing, "fire", lambda climb, now, back, *more: sizes.append(now.held.count()) or fire(climb, now, back, *more))
    stats = RunStats()
    got = {r.term for r in baselines.naive(form, seeds_of(spark, [30]), stats).collect()}
    assert got == set(range(27, 81)) and stats.nodes == 1 + 2**2 + 6**2 + 18**2 + 54**2
    assert max(sizes) <= 2 * 81


def test_cycles_are_looked_for_once_a_form(spark, monkeypatch):
    """Strategies that count climbs ask the same of one form and the same seeds; other seeds are asked about anew."""
    asked, cyclic = [], baselines.is_cyclic
    monkeypatch.setattr(baselines, "is_cyclic", lambda arcs: asked.append(1) or cyclic(arcs))
    form, seeds = baselines.Form(frame(spark, {(2, 3), (0, 9)}), frame(spark, {(1, 2), (0, 0)}), frame(spark, {(3, 4)})), seeds_of(spark, [1])
    for f in (baselines.counting, baselines.generalized_counting):
        assert [r["term"] for r in f(form, seeds).collect()] == [4]
    assert len(asked) == 1
    other = seeds_of(spark, [0])
    for _ in range(2):
        with pytest.raises(ValueError):
            baselines.counting(form, other)
    assert len(asked) == 2


def test_without_a_climb_pairs_are_bits(spark, monkeypatch):
    """Several blocks and components, repeated facts: answers and counters are those of the pairs, no pair is a row."""
    rng = random.Random(3)
    base, back = [(0, 1), (0, 1), (50, 51), *((rng.randrange(30), rng.randrange(30)) for _ in range(9))], [(rng.randrange(30), rng.randrange(30)) for _ in range(40)]
    join = lambda p: [(x, z) for x, y in p for w, z in back if w == y]
    every, delta, fired, now, again = set(base), set(base), len(set(base)), set(base), 0
    while delta:
        fired, delta, last = fired + len(join(delta)), set(join(delta)) - every, every
        every = last | delta
    while True:
        made = [*base, *join(now)]
        again += len(made)
        if set(made) == now:
            break
        now = set(made)
    monkeypatch.setattr(baselines.rows, "BITS", 100)
    monkeypatch.setattr(baselines.sharing, "fire", None)
    form = baselines.Form(frame(spark, base), None, frame(spark, back))
    for f, firings in ((baselines.naive, again), (baselines.semi_naive, fired)):
        stats = RunStats(detail=True)
        assert {r.term for r in f(form, seeds_of(spark, [0, 50]), stats).collect()} == {y for x, y in every if x in (0, 50)}
        ends = {y for _, y in every}
        assert (stats.firings, stats.nodes, stats.facts) == (firings, len(now), len(set(base)) + len({p for p in back if p[0] in ends}))


def test_a_round_is_written_once(spark, monkeypatch):
    """What a round fires is counted as it passes: repeated rows are not written before they go."""
    written, once = [], baselines.cut_count
    monkeypatch.setattr(baselines, "cut_count", lambda df: written.append(1) or once(df))
    climb = {(1, 2), (1, 3), (2, 4), (3, 4)}
    form = baselines.Form(frame(spark, {(4, 4)}), frame(spark, climb), frame(spark, {(b, a) for a, b in climb}))
    stats = RunStats()
    assert {r["term"] for r in baselines.counting(form, seeds_of(spark, [1]), stats).collect()} == {1}
    # up 1; 2 3; 4 4; nothing, down 4; 2 3; 1 1
    assert (stats.firings, stats.nodes, stats.rounds) == (2 + 2 + 1 + 2 + 2, 1 + 2 + 1 + 1 + 2 + 1, 6) and len(written) == 7
    stats = RunStats()
    baselines._ask(form, seeds_of(spark, [1]), stats, True)
    assert stats.firings == 2 + 4 + 4  # the last round leaves nothing, and fired all the same


def test_steps_are_followed_one_after_another(spark):
    """What two relations lead to together is never listed as pairs."""
    one = frame(spark, {(1, 7), (2, 7), (2, 8), (3, 8), (4, 9)})
    form = baselines.Form(frame(spark, {(k, k) for k in range(1, 5)}), None, (one, one.select(F.col("dst").alias("src"), F.col("src").alias("dst"))))
    stats = RunStats(detail=True)
    assert {r["term"] for r in baselines.push_selection(form, seeds_of(spark, [1]), stats).collect()} == {1, 2, 3}
    assert stats.nodes == 3 and stats.facts == 1 + 4 + 4


def test_near_vectors_meet_once_a_group():
    """Blocks against blocks: what brute force finds, a vector once for all asked ones that agree in the other columns."""
    import pyarrow as pa

    from walklog.sources.bindings import _met_blocks

    rng = random.Random(3)
    rows = [(i, [rng.gauss(0, 1) for _ in range(4 if i % 7 else 5)]) for i in range(60)]
    unit = {i: [x / sum(y * y for y in e) ** 0.5 for x in e] for i, e in rows}
    asked = [(i % 3, i) for i in range(0, 60, 2)]
    want = {(g, v) for g, i in asked for v in unit if v != i and len(unit[v]) == len(unit[i]) and sum(a * b for a, b in zip(unit[i], unit[v], strict=True)) >= 0.3}
    left = pa.table({"vec_id": list(unit), "e": list(unit.values())})
    right = pa.table({"g": [g for g, _ in asked], "term": [i for _, i in asked], "__e": [unit[i] for _, i in asked]})
    got = [tuple(r.values()) for r in _met_blocks(["g"], 0.3)(left, right).to_pylist()]
    assert set(got) == want and len(got) <= 2 * len(want)  # once for each length


def test_chains_of_addresses_need_no_round_an_address(spark):
    rows = legs(spark, [(0, 0, 1, 1), *((1, t, 2, t + 50) for t in range(1, 31))])
    heads = rows.where("head.place = 0").select(F.col("head").alias("term"))
    for mode in ("aligned", "per_tail"):
        stats = RunStats()
        assert nary.relay(spark, rows, heads, mode, stats).count() == 1 + 29
        assert stats.nodes == 29 and stats.rounds == 1, mode
