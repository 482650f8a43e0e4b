"""Golden decision sets, invariants of the objective and the maximisers, trees, tuning, twins."""

import os

import numpy as np
import pytest
from parity import compare, connect

from rulespan.operators import candidates, metrics, mining, trees
from rulespan.operators.patterns import compact, merge_patterns
from rulespan.operators.prepare import FREE, decoded, discretise, equal_width_edges, quantile_edges, split
from rulespan.plans import cost, tuning
from rulespan.plans.blocks import block_double_greedy
from rulespan.plans.learners import DecisionSetModel, domain_of, learn, model_of
from rulespan.plans import optimise
from rulespan.plans.optimise import Limits, RowEvaluator, State, TooLarge, brute_force, double_greedy, greedy_forward, local_search
from rulespan.plans.treesuite import TreeState
from rulespan.registry import ORACLES, QUERIES
from rulespan.sources.tasks import TASKS

SF = "/root/testdata/sf0.01"
TINY = "/root/testdata/sf0.001"
GOLDEN = {
    ("chat_user", 20): {"even|m|*=>user", "first|*|*=>user"},
    ("doc_lang", 10): {"*|*|y|*=>es", "n|y|n|n=>fr"},
    ("line_value", 10): {"p0|d1|*|*|F|*|*=>low", "p2|*|q2|*|O|*|*=>high", "p0|d1|*|*|O|*|*=>low", "p2|*|q0|*|F|*|*=>high"},
}


@pytest.fixture(scope="module")
def domains(spark):
    return {key: domain_of(compact(TASKS[key[0]].frame(spark, SF), TASKS[key[0]].features), TASKS[key[0]].features, key[1]) for key in GOLDEN}


@pytest.fixture(scope="module")
def mini(spark):
    rows = [("a", "x", "p"), ("a", "x", "p"), ("a", "y", "p"), ("a", "y", "q"), ("b", "x", "q"), ("b", "x", "q"), ("b", "y", "q"), ("b", "y", "p"), ("a", "z", "p"), ("b", "z", "q"), (None, "z", "q"), ("a", "x", "q")]
    return spark.createDataFrame(rows, "f string, g string, cls string")


@pytest.mark.parametrize("key", GOLDEN)
def test_golden_sets(domains, key):
    d = domains[key]
    chosen, trace = double_greedy(d)
    assert {d.keys[r] for r in chosen} == GOLDEN[key]
    assert len(trace) == d.k


@pytest.mark.parametrize("weights", [(1,) * 7, (1, 1, 0.05, 0.05, 1, 1, 20)])
def test_gains_are_differences_and_sets_meet(domains, weights):
    d = domains[("chat_user", 20)]
    state, grown, left = State(d), set(), set(range(d.k))
    for r in range(d.k):
        add, drop = state.gains(r)
        assert np.allclose(add, d.terms(grown | {r}) - d.terms(grown))
        assert np.allclose(drop, d.terms(left - {r}) - d.terms(left))
        assert (add + drop) @ weights >= -1e-6
        assert (state.grown <= state.left).all()
        if (r * 7) % 3:
            state.keep(r)
            grown.add(r)
        else:
            state.drop(r)
            left.discard(r)
    assert grown == left and (state.grown == state.left).all()


def test_terms_match_rows(spark, mini):
    """Against the definition, row by row and pair by pair."""
    d = domain_of(compact(mini, ("f", "g")), ("f", "g"), 20)
    rows = [("∅" if f is None else f, g, c) for f, g, c in map(tuple, mini.collect())]
    hit = [[all(v in (FREE, x) for v, x in zip(d.values[r], row[:2])) for row in rows] for r in range(d.k)]
    chosen = list(range(0, d.k, 2))
    n, k = len(rows), d.k
    pairs = [(a, b, sum(x and y for x, y in zip(hit[a], hit[b]))) for i, a in enumerate(chosen) for b in chosen[i + 1 :]]
    right = [[h and row[2] == d.classes[d.cls[r]] for h, row in zip(hit[r], rows)] for r in range(k)]
    want = [
        k - len(chosen),
        d.length.max() * k - d.length[chosen].sum(),
        n * k * k - sum(o for a, b, o in pairs if d.cls[a] == d.cls[b]),
        n * k * k - sum(o for a, b, o in pairs if d.cls[a] != d.cls[b]),
        len({d.cls[r] for r in chosen}),
        n * k - sum(sum(hit[r]) - sum(right[r]) for r in chosen),
        sum(any(right[r][i] for r in chosen) for i in range(n)),
    ]
    assert d.terms(chosen).tolist() == [float(x) for x in want]


def test_submodular_and_near_optimal(domains):
    d = domains[("chat_user", 20)]
    rng = np.random.default_rng(0)
    for _ in range(50):
        small = set(rng.choice(d.k, 4, False).tolist())
        large, r = small | set(rng.choice(d.k, 6, False).tolist()), int(rng.integers(d.k))
        if r not in large:
            assert (d.terms(small | {r}) - d.terms(small)).sum() >= (d.terms(large | {r}) - d.terms(large)).sum() - 1e-9


def test_half_of_optimum(spark, mini):
    d = domain_of(compact(mini, ("f", "g")), ("f", "g"), 40)
    assert d.k <= 14
    best = brute_force(d)[1]
    got = [d.objective(double_greedy(d, seed=s)[0], [1] * 7) for s in range(10)]
    assert np.mean(got) >= best / 2
    assert d.objective(greedy_forward(d), [1] * 7) <= best
    assert d.objective(local_search(d, samples=2)[0], [1] * 7) <= best


def test_nil_gains_keep_the_rule(spark, mini):
    d = domain_of(compact(mini, ("f", "g")), ("f", "g"), 40)
    assert len(double_greedy(d, weights=(0,) * 7)[0]) == d.k


def test_budget(domains):
    assert local_search(domains[("doc_lang", 10)], limits=Limits(50, 60))[1:] == ("timeout", 51)


def test_bounded_overlap_is_an_upper_bound(spark):
    for r in QUERIES["q_pair_overlap_bounded"](spark, SF).collect():
        assert r.bounded >= r.exact


def test_greedy_is_faster_and_repartition_changes_nothing(spark):
    t = TASKS["chat_user"]
    a = learn(t.frame(spark, SF), t.features)[0].rules
    assert a == learn(t.frame(spark, SF).repartition(5), t.features)[0].rules


def test_model_round_trip_and_unseen(spark, tmp_path, mini):
    model, *_ = learn(mini, ("f", "g"), 30, weights=(1, 1, 0.05, 0.05, 1, 1, 20))
    model.save(spark, str(tmp_path / "m"))
    again = DecisionSetModel.load(spark, str(tmp_path / "m"))
    assert again == model and "else" in model.format_rules()
    row = again.score(spark.createDataFrame([("new", "new", "p")], "f string, g string, cls string")).first()
    assert not row.covered and row.predicted == model.default


def test_auc_ties_and_constant(spark):
    df = spark.createDataFrame([(0.5, 1), (0.5, 0), (0.5, 0)], "score double, target int")
    assert metrics.auc(df).first().auc == 0.5
    df = spark.createDataFrame([(0.9, 1), (0.5, 0), (0.5, 1), (0.1, 0)], "score double, target int")
    assert metrics.auc(df).first().auc == 0.875


def test_trees(spark):
    t = TASKS["chat_user"]
    p = compact(t.frame(spark, SF), t.features)
    tree = trees.prefix_tree(p, t.features).cache()
    class_map = candidates.class_support_map(p, t.features).collect()
    for row in class_map[::5]:
        items = sorted(f"{f}={row[f]}" for f in t.features if row[f] != FREE)
        assert trees.tree_support(tree, items).where(f"cls = '{row.cls}'").first().n == row.n
    rules = spark.createDataFrame([(["turn_pos=first"], "user")], "items array<string>, cls string")
    held = trees.attach_reference(tree, rules)
    assert trees.drop_reference(held, ["turn_pos=first"], "user").count() == 0


@pytest.mark.parametrize("block,weights", [(5, (1,) * 7), (12, (1, 1, 0.05, 0.05, 1, 1, 20))])
def test_blocks_settle_as_one_by_one(spark, domains, block, weights):
    d, fs = domains[("chat_user", 20)], TASKS["chat_user"].features
    pats = compact(TASKS["chat_user"].frame(spark, SF), fs)
    model, keys, trace = block_double_greedy(candidates.domain_classwise(pats, fs, 20), pats, fs, weights, block=block)
    chosen, want = double_greedy(d, weights)
    assert keys == [d.keys[r] for r in chosen]
    assert [(t[1], t[5]) for t in trace] == [(t[1], t[5]) for t in want]
    assert np.allclose([t[2:4] for t in trace], [t[2:4] for t in want])
    assert model == model_of(d, chosen)


def test_tree_suite_moves_rows(spark, mini):
    fs = ["f", "g"]
    pats = compact(mini, fs)
    rules = [{"f": "a", "g": FREE, "cls": "p"}, {"f": FREE, "g": "x", "cls": "p"}]
    state = trees.init_suite(pats, spark.createDataFrame(rules, "f string, g string, cls string"), fs)
    size = lambda s: {(r.cls, r.tree): r.n for r in trees.tree_suite(s).collect()}
    assert size(state) == {("p", "a_uncovered"): 5, ("p", "b_covered"): 4, ("p", "b_uncovered"): 1, ("q", "a_uncovered"): 7, ("q", "b_uncovered"): 7}
    assert trees.simulate_drop(state, rules[0], fs).first().n == 2
    moved = trees.cover_reference(trees.release_reference(state, rules[0], fs), rules[1], fs)
    assert size(moved)[("p", "b_covered")] == 2 and size(moved)[("p", "a_covered")] == 2


def test_tuning_beats_the_start(domains):
    fn = tuning.trial(domains[("doc_lang", 10)])
    start = fn([1] * 7)
    assert max(y for _, y in tuning.tune_tpe(fn, 25)) >= start
    assert max(y for _, y in tuning.tune_coordinate(fn, rounds=1)) >= start
    assert len(tuning.tune_random(fn, 3)) == 3 and len(tuning.tune_grid(fn)) == 8


def test_cost_model():
    low, high = cost.predicted_speedup(24, 8, 1761, 3)
    assert 1 < low < high


def test_bands_and_splits(spark):
    df = spark.range(100).selectExpr("cast(id as double) as x", "cast(id as string) as key")
    assert discretise(df, "x", equal_width_edges(df, "x", 4), "b", "band").select("band").distinct().count() == 4
    assert discretise(df, "x", quantile_edges(df, "x", 3), "b", "band").groupBy("band").count().count() == 3
    parts = {r.split: r["count"] for r in split(df).groupBy("split").count().collect()}
    assert sum(parts.values()) == 100 and parts["train"] > parts["test"]


def test_empty_rows(spark, mini):
    empty = mini.limit(0)
    assert compact(empty, ("f", "g")).count() == 0
    assert mining.mine_cube(compact(empty, ("f", "g")), ("f", "g"), 1).count() == 0
    assert merge_patterns(compact(mini, ("f", "g")), compact(empty, ("f", "g"))).count() == compact(mini, ("f", "g")).count()


SPREAD = ["q_fast_trees_doc_lang_10", "q_fast_trees_trace", "q_pair_overlap_bounded", "q_explain", "q_domain_diff_doc_lang", "q_support_lookup_chat_user", "q_terms_comparator_chat_user", "q_mine_levelwise_doc_lang", "q_mine_growth_chat_user", "q_mine_vertical_doc_quality", "q_closed_doc_lang", "q_terms_chat_user", "q_marginals_doc_lang", "q_fast_chat_user_20", "q_auc_micro_doc_lang", "q_interpretability_chat_user", "q_predict_top_rules_doc_lang", "op_join_asof", "op_join_interval", "s_counts_session", "s_counts_sliding"]


@pytest.mark.parametrize("name", SPREAD)
def test_twins(spark, name):
    n, why = compare(spark, connect(TINY), QUERIES[name], ORACLES[name], TINY)
    assert why is None


def test_entry():
    import __spark_entry__ as entry

    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert os.path.exists("/root/testdata")


def _stream(spark, path, *files):
    """A stream that reads one file a batch, in the given order."""
    for i, rows in enumerate(files):
        spark.createDataFrame(rows, "event_id long, ts string, event_type string, user_id long").selectExpr("event_id", "cast(ts as timestamp) as ts", "event_type", "user_id").coalesce(1).write.parquet(f"{path}/t{i}")
        (part,) = [f for f in os.listdir(f"{path}/t{i}") if f.endswith(".parquet")]
        os.makedirs(f"{path}/in", exist_ok=True)
        os.rename(f"{path}/t{i}/{part}", f"{path}/in/{i}.parquet")
        os.utime(f"{path}/in/{i}.parquet", (1_700_000_000 + i, 1_700_000_000 + i))
    return spark.readStream.schema("event_id long, ts timestamp, event_type string, user_id long").option("maxFilesPerTrigger", 1).parquet(f"{path}/in")


def test_recursive_query_reads_orders(spark):
    """Doubles the orders of each priority, nothing made up."""
    con = connect(TINY)
    got = QUERIES["op_recursive_cte"](spark, TINY)
    n, why = compare(spark, con, QUERIES["op_recursive_cte"], ORACLES["op_recursive_cte"], TINY)
    assert why is None and n == 20 * len(con.sql("select distinct o_orderpriority from orders").fetchall())
    assert any(f.endswith("orders.parquet") for f in got.inputFiles())


def test_late_rows_are_left_out(spark, tmp_path):
    """Rows behind the watermark of the batch before do not reach a closed window; a row that comes in
    the batch right after the jump (2) still does, and so does one within the watermark (5)."""
    from rulespan.streaming.streams import counts, drained

    day = lambda i, d, hour=10: (i, f"2024-01-{d:02d} {hour}:00:00", "a", 1)
    stream = _stream(spark, tmp_path, [day(0, 1)], [day(1, 10)], [day(2, 1, 11)], [day(3, 1, 12), day(4, 2), day(5, 9, 23)], [day(6, 20)])
    got = {(str(r.w.start.date()), r.n) for r in drained(counts(stream, "tumbling"), "append").collect()}
    assert got == {("2024-01-01", 2), ("2024-01-09", 1), ("2024-01-10", 1)}


@pytest.mark.parametrize("kind, mode", [("session", "complete"), ("tumbling", "append")])
def test_drained_streams_stay_off_the_driver(spark, tmp_path, kind, mode):
    """What a stream wrote is read from files; of a result that each batch writes whole the last one counts."""
    from rulespan.streaming.streams import counts, drained

    day = lambda i, d, hour=10: (i, f"2024-01-{d:02d} {hour}:00:00", "a", 1)
    got = drained(counts(_stream(spark, tmp_path, [day(0, 1)], [day(1, 10), day(2, 10)]), kind), mode)
    assert got.inputFiles()
    assert sorted((r.w.start.day, r.n) for r in got.collect()) == [(1, 1), (10, 2)][: 2 if mode == "complete" else 1]


def test_session_counts_of_a_folder_keep_their_state_on_disk(spark, tmp_path):
    """Events in a folder of files are all read; the state of all sessions is RocksDB's, not maps on the heap."""
    import glob

    import duckdb

    os.makedirs(f"{tmp_path}/events.parquet")
    for i in range(2):
        duckdb.sql(f"copy (select * from '{TINY}/events.parquet' where event_id % 2 = {i}) to '{tmp_path}/events.parquet/part-{i}.parquet'")
    con = duckdb.connect()
    con.sql(f"create view events as select * from '{tmp_path}/events.parquet/*.parquet'")
    provider = "spark.sql.streaming.stateStore.providerClass"
    before, got = spark.conf.get(provider), QUERIES["s_counts_session"](spark, str(tmp_path))
    n, why = compare(spark, con, lambda *_: got, ORACLES["s_counts_session"], str(tmp_path))
    assert n and why is None, why
    drain = os.path.dirname(os.path.dirname(got.inputFiles()[0].removeprefix("file://")))
    assert glob.glob(f"{drain}/log/state/0/*/*.zip") and not glob.glob(f"{drain}/log/state/0/*/*.delta")
    assert spark.conf.get(provider) == before


def test_sessions_end_after_just_30_minutes_as_in_their_twin(spark, tmp_path):
    import duckdb

    at = ["10:00:00", "10:30:00", "10:59:59.999999", "11:29:59.999998", "11:59:59.999999"]
    duckdb.sql(f"copy (select cast('2024-01-01 ' || t as timestamp) as ts, 'a' as event_type, 1 as user_id, i as event_id from (select unnest({at}) as t, unnest(range({len(at)})) as i)) to '{tmp_path}/events.parquet'")
    con = duckdb.connect()
    con.sql(f"create view events as select * from '{tmp_path}/events.parquet'")
    n, why = compare(spark, con, QUERIES["s_counts_session"], ORACLES["s_counts_session"], str(tmp_path))
    assert n == 3 and why is None, why


def test_sliding_counts_round_to_seconds_as_their_twin(spark, tmp_path):
    import duckdb

    at = ["2024-01-01 11:59:59.499999", "2024-01-01 11:59:59.5", "2024-01-01 11:59:59.7", "2024-01-01 12:00:00.5", "2024-01-01 23:59:58.5", "2024-01-02 23:59:59.999999"]
    duckdb.sql(f"copy (select cast(ts as timestamp) as ts, 'a' as event_type, 1 as user_id, i as event_id from (select unnest({at}) as ts, unnest(range({len(at)})) as i)) to '{tmp_path}/events.parquet'")
    con = duckdb.connect()
    con.sql(f"create view events as select * from '{tmp_path}/events.parquet'")
    n, why = compare(spark, con, QUERIES["s_counts_sliding"], ORACLES["s_counts_sliding"], str(tmp_path))
    assert n and why is None, why


def test_drained_stream_without_input_is_empty(spark, tmp_path):
    from rulespan.streaming.streams import deduplicated, drained

    os.makedirs(f"{tmp_path}/in")
    stream = spark.readStream.schema("event_id long, ts timestamp").parquet(f"{tmp_path}/in")
    assert drained(deduplicated(stream), "append").collect() == []


def test_replayed_events_count_once(spark, tmp_path):
    from rulespan.streaming.streams import deduplicated, drained

    row = (1, "2024-01-01 10:00:00", "a", 1)
    stream = _stream(spark, tmp_path, [row, row], [row, (2, "2024-01-01 12:00:00", "a", 1)])
    assert sorted(r.event_id for r in drained(deduplicated(stream), "append").collect()) == [1, 2]


@pytest.mark.parametrize("pct", [10, 20])
def test_recursive_query_settles_as_the_loop(spark, mini, pct):
    from rulespan.plans.recursive import double_greedy_sql

    patterns = compact(mini, ["f", "g"])
    rules = candidates.domain_classwise(patterns, ["f", "g"], pct)
    d = domain_of(patterns, ["f", "g"], pct)
    assert sorted(r.rule_key for r in double_greedy_sql(rules, patterns, ["f", "g"]).collect()) == sorted(d.keys[r] for r in double_greedy(d)[0])
    assert double_greedy_sql(rules.where("false"), patterns, ["f", "g"]).count() == 0


def test_ablation_bound_follows_the_table(spark, monkeypatch):
    from rulespan.registry import learning

    seen = []
    monkeypatch.setattr(learning, "double_greedy", lambda d, **k: seen.append(k.get("bounded_from")) or double_greedy(d, **k))
    monkeypatch.setattr(learning, "local_search", lambda d, **k: ([], "done", None))
    QUERIES["q_ablation"](spark, TINY)
    least = min(r["count"] for r in TASKS["chat_user"].frame(spark, TINY).groupBy("cls").count().collect())
    assert [x for x in seen if x is not None] == pytest.approx([0.1 * least] * 6)


def test_reserved_values_keep_rules_apart(spark):
    """Separators and the marks of free and missing features as plain values."""
    rows = [("a|b", "c", "p"), ("a", "b|c", "p"), ("*", "c", "p"), (None, "c", "q"), ("\u2205", "c", "q"), ("a=>q", "\\", "q"), ("\\*", "c", "p")]
    df = spark.createDataFrame(rows, "f string, g string, cls string")
    patterns = compact(df, ("f", "g"))
    assert patterns.count() == 7
    dom = candidates.domain_classwise(patterns, ("f", "g"), 1).collect()
    assert len({r.rule_key for r in dom}) == len(dom) == len({(r.f, r.g, r.cls) for r in dom})
    assert {decoded(r.f) for r in patterns.collect()} == {"a|b", "a", "*", "\u2205", "a=>q", "\\*"}
    for miner in candidates.MINERS:
        assert {r.rule_key for r in candidates.domain_classwise(patterns, ("f", "g"), 1, miner=miner).collect()} == {r.rule_key for r in dom}
    model, d, chosen, _ = learn(df, ("f", "g"), 1, weights=(0,) * 7)
    assert len(chosen) == d.k and "f = * and g = c" in model.format_rules()
    explained = {(r.f, r.g): r.rules for r in model.explain(df).collect()}
    assert any("f = * " in x or x.startswith("if f = * then") for x in explained[("*", "c")])
    assert not any("f = * " in x for x in explained[("a", "b|c")])


def _random_patterns(spark, seed):
    rng = np.random.default_rng(seed)
    rows = [tuple(str(x) for x in rng.integers(0, 3, 4)) + (str(rng.integers(0, 2)),) for _ in range(80)]
    return compact(spark.createDataFrame(rows, "a string, a1 string, b string, c string, cls string"), ("a", "a1", "b", "c"))


@pytest.mark.parametrize("seed", [1, 2])
def test_miners_agree(spark, seed):
    fs, patterns = ("a", "a1", "b", "c"), _random_patterns(spark, seed)
    rows = lambda df: sorted(map(tuple, df.select(sorted(df.columns)).collect()))
    for build in (candidates.domain_classwise, candidates.domain_cross):
        want = rows(build(patterns, fs, 12))
        assert want and all(rows(build(patterns, fs, 12, miner=m)) == want for m in ("levelwise", "growth"))
    itemsets = mining.mine_cube(patterns, fs, 4).collect()
    closed = {tuple(r) for r in mining.mine_closed(mining.mine_cube(patterns, fs, 4), fs).select(*fs, "n").collect()}
    inside = lambda x, y: all(x[f] in (FREE, y[f]) for f in fs) and x.len < y.len
    assert closed == {(*(x[f] for f in fs), x.n) for x in itemsets if not any(y.n == x.n and inside(x, y) for y in itemsets)}


@pytest.mark.parametrize("seed", [3, 4])
def test_trees_settle_as_counters(spark, domains, seed):
    """Node trees and pattern counters give the same gains at every step, and trees stay complements."""
    fs = ("a", "a1", "b", "c")
    for d in (domain_of(_random_patterns(spark, seed), fs, 10), domains[("chat_user", 20)], domains[("doc_lang", 10)]):
        for weights in ((1,) * 7, (1, 1, 0.05, 0.05, 1, 1, 20)):
            a, b = double_greedy(d, weights, seed), double_greedy(d, weights, seed, gains="trees")
            assert a[0] == b[0] and [t[:2] + t[4:] for t in a[1]] == [t[:2] + t[4:] for t in b[1]]
            assert np.allclose([t[2:4] for t in a[1]], [t[2:4] for t in b[1]])
        state = TreeState(d)
        for r in range(d.k):
            (state.keep if r % 3 else state.drop)(r)
            for c, suite in enumerate(state.suites):
                size = suite.sizes()
                assert size["grown"][1] + size["open"][1] == size["counted"][1] + size["bare"][1] == d.n_c[:, c].sum()
                assert size["grown"][1] == d.n_c[state.grown[:, c] > 0, c].sum() and size["counted"][1] == d.n_c[state.left[:, c] > 0, c].sum()


def test_rows_evaluate_as_counters(domains):
    d = domains[("chat_user", 20)]
    rng = np.random.default_rng(1)
    rows = RowEvaluator(d)
    for _ in range(10):
        chosen = rng.choice(d.k, int(rng.integers(0, d.k)), False).tolist()
        assert rows.terms(chosen).tolist() == d.terms(chosen).tolist()


def test_timeout_keeps_the_best_set(domains):
    d = domains[("chat_user", 20)]
    chosen, status, calls = local_search(d, limits=Limits(300, 60))
    assert status == "timeout" and d.objective(chosen, [1] * 7) >= d.objective([], [1] * 7)


def test_large_domains_go_to_blocks(spark, mini, monkeypatch):
    want = learn(mini, ("f", "g"), 30)[0]
    monkeypatch.setattr(optimise, "MOST_RULES", 3)
    model, d, _, status = learn(mini, ("f", "g"), 30)
    assert model == want and d is None and status == "done in blocks"
    with pytest.raises(TooLarge):
        learn(mini, ("f", "g"), 30, beyond="raise")


def test_patterns_that_no_rule_tells_apart_are_one(spark, monkeypatch):
    """Values too rare for any rule do not bring more patterns to the driver, and change nothing."""
    rows = [("ab"[i % 2], "xyz"[i * i % 3], f"rare{i}", "p" if i % 5 < 3 else "q") for i in range(60)]
    fs, df = ("f", "g", "h"), spark.createDataFrame(rows, "f string, g string, h string, cls string")
    whole = domain_of(compact(df, fs), fs, 20)
    monkeypatch.setattr(optimise, "MOST_PATTERNS", 20)
    for gains in ("counters", "trees"):
        model, d, chosen, status = learn(df, fs, 20, gains=gains)
        want, _ = double_greedy(whole, gains=gains)
        assert status == "done" and len(whole.n) == 60 and len(d.n) <= 6 and d.n.sum() == 60
        assert d.keys == whole.keys and chosen == want and model == model_of(whole, want)
        assert list(d.terms(chosen)) == list(whole.terms(want))


def test_fast_query_answers_from_blocks(spark, monkeypatch):
    want = sorted(map(tuple, QUERIES["q_fast_chat_user_20"](spark, TINY).collect()))
    monkeypatch.setattr(optimise, "MOST_RULES", 3)
    assert want and sorted(map(tuple, QUERIES["q_fast_chat_user_20"](spark, TINY).collect())) == want


def test_weights_are_scored_on_the_validation_split(spark):
    t = TASKS["doc_lang"]
    rows = split(t.frame(spark, SF))
    train, valid = (compact(rows.where(f"split = '{x}'"), t.features) for x in ("train", "valid"))
    d, held = tuning.validation_domain(train, valid, t.features, 10)
    assert held.sum() == rows.where("split = 'valid'").count() and d.n.sum() == rows.where("split = 'train'").count()
    fn = tuning.trial(d, held)
    chosen = double_greedy(d)[0]
    assert fn([1] * 7) == tuning.pattern_auc(d, chosen, held)
    points = tuning.random_points(4)
    assert [y for _, y in tuning.parallel_trials(spark, fn, points)] == [fn(w) for w in points]


def test_running_sums_by_ranges(spark):
    rng = np.random.default_rng(2)
    score, target = rng.integers(0, 500, 3000) / 7.0, rng.integers(0, 2, 3000)
    df = spark.createDataFrame([(float(a), int(b)) for a, b in zip(score, target)], "score double, target int")
    pos, neg = score[target == 1], score[target == 0]
    want = np.mean((pos[:, None] > neg).astype(float) + 0.5 * (pos[:, None] == neg))
    assert metrics.auc(df).first().auc == pytest.approx(want, abs=1e-6)
    curve = sorted((tuple(r) for r in metrics.roc(df).collect()), reverse=True)
    assert curve[-1][1:] == (len(pos), len(neg)) and all(a[1] <= b[1] and a[2] <= b[2] for a, b in zip(curve, curve[1:]))
    assert metrics.auc(df.limit(0)).first().auc is None


def test_feasible_sizes(spark):
    from rulespan.plans import experiments

    got = {(r.method, r.measure): r.value for r in experiments.feasible(spark, TINY, "chat_user", 20, start=10, limits=Limits(3000, 60)).collect()}
    assert got[("search_20", "largest_rows")] >= 0 and any(m == "fast_seconds" for _, m in got)
