"""Mining against brute force, its invariants, and maintenance along chains of random changes."""

import random

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from structmine import model, notation
from structmine.plans import baseline, contain, encode, evolve, maintain, mining
from structmine.session import literal_rows


def random_tree(rng, labels="abc", depth=3):
    kind = rng.choice("{<")
    names = rng.sample(labels, rng.randint(1, len(labels)))
    names = sorted(names) if kind == "{" else names
    inside = [f"{n}: {random_tree(rng, labels, depth - 1)}" if depth > 1 and rng.random() < 0.35 else n for n in names]
    return kind + ", ".join(inside) + {"{": "}", "<": ">"}[kind]


def forest_texts(seed, n):
    rng = random.Random(seed)
    return {i: "r: " + random_tree(rng, "abc"[: rng.choice([2, 3])], 2) for i in range(n)}


def lattice_of(result):
    return {r.key: (r.n, r.status) for r in result.lattice.collect()}


@pytest.mark.parametrize("reading", ["tree", "sequence", "ordered"])
@pytest.mark.parametrize("engine", ["bitmap", "scan"])
@pytest.mark.parametrize("seed", [1, 2])
def test_equals_brute_force(spark, reading, engine, seed):
    shapes = encode.shapes(model.from_notation(spark, forest_texts(seed, 7)), reading)
    rows = [([list(s) for s in r.seq], r.weight) for r in shapes.collect()]
    for support in ("0.3", "0.6"):
        truth = baseline.enumerate_patterns(rows, support, reading)
        found = lattice_of(mining.mine(shapes, support, reading, engine))
        assert found == truth


def test_long_sequences_cross_word_bounds(spark):
    long = "|".join(f"L:{'ab'[i % 2]}:1" for i in range(130))
    rows = literal_rows(spark, [{"collection": "c", "text": long, "weight": 2}, {"collection": "c", "text": "L:b:1|L:a:1", "weight": 1}], "collection:string,text:string,weight:bigint")
    shapes = evolve.with_seq(rows, "sequence")
    a = lattice_of(mining.mine(shapes, "0.9", "sequence", "bitmap", max_k=3))
    b = lattice_of(mining.mine(shapes, "0.9", "sequence", "scan", max_k=3))
    assert a == b and a["L:b:1|L:a:1"] == (3, "F")


def test_factored_mining_finds_the_same_maximal(spark):
    texts = {1: "r: {a, b, c: {d}}", 2: "r: {a, b, c: {e}}", 3: "r: {a, b, c: {d, e}, f}", 4: "r: {a, b, f}"}
    shapes = encode.shapes(model.from_notation(spark, texts))
    plain = {(r.key, r.n) for r in mining.mine(shapes, "0.5").maximal().collect()}
    factored = {(r.key, r.n) for r in mining.mine_maximal_factored(shapes, "0.5").collect()}
    assert plain == factored


def test_doubling_all_trees_changes_no_support(spark):
    texts = forest_texts(5, 6)
    once = mining.mine(encode.shapes(model.from_notation(spark, texts)), "0.4")
    twice = mining.mine(encode.shapes(model.from_notation(spark, texts | {i + 100: t for i, t in texts.items()})), "0.4")
    assert {k: (2 * n, s) for k, (n, s) in lattice_of(once).items()} == lattice_of(twice)


def test_rethreshold_equals_mining_anew(spark):
    shapes = encode.shapes(model.from_notation(spark, forest_texts(8, 8)))
    raised = mining.rethreshold(mining.mine(shapes, "0.25"), "0.6")
    assert lattice_of(raised) == lattice_of(mining.mine(shapes, "0.6"))
    with pytest.raises(ValueError):
        mining.rethreshold(raised, "0.5")


def snapshot(spark, texts):
    from pyspark.sql import functions as F

    forest = model.from_notation(spark, texts)
    return forest.select("collection", "source", "tree_id", F.array_join(model.paths(F.col("nodes")), "|").alias("text"))


def test_chain_of_changes_equals_mining_anew(spark):
    rng = random.Random(11)
    texts = forest_texts(20, 8)
    before = snapshot(spark, texts)
    result = mining.mine(evolve.snapshot_shapes(before), "0.4")
    for step in range(3):
        for i in rng.sample(sorted(texts), 2):
            del texts[i]
        for i in range(2):
            texts[100 * (step + 1) + i] = "r: " + random_tree(rng, "abcd", 2)
        i = rng.choice(sorted(texts))
        texts[i] = "r: " + random_tree(rng, "abc", 2)
        after = snapshot(spark, texts)
        delta = evolve.diff(before, after)
        shapes = evolve.snapshot_shapes(after)
        signed = evolve.signed_shapes(delta)
        again = maintain.rerun(shapes, result)
        told = evolve.gate(result.lattice, delta, signed, "tree", mining.thresholds(shapes, "0.4")).first()
        if not told.fires:
            assert {k for k, (_, s) in lattice_of(result).items() if s == "F"} == {k for k, (_, s) in lattice_of(again).items() if s == "F"}
        result = maintain.apply(result, signed, shapes)
        assert lattice_of(result) == lattice_of(again)
        before = after


def test_empty_forest(spark):
    empty = model.from_notation(spark, {1: "r: {a}"}).filter("tree_id > 5")
    for reading in encode.READINGS:
        assert mining.mine(encode.shapes(empty, reading), "0.5", reading).lattice.count() == 0


@settings(max_examples=60, deadline=None)
@given(st.integers(0, 10_000))
def test_notation_round_trip(seed):
    text = "r: " + random_tree(random.Random(seed), "abcd", 3)
    once = notation.format(notation.parse(text))
    assert notation.format(notation.parse(once)) == once


@settings(max_examples=60, deadline=None)
@given(st.integers(0, 10_000))
def test_a_pruned_tree_is_contained(seed):
    rng = random.Random(seed)
    whole = notation.nodes(notation.parse("r: " + random_tree(rng, "abc", 3)))
    leaves = [n for n in whole if n["is_leaf"]]
    gone = {n["id"] for n in rng.sample(leaves, min(2, len(leaves) - 1))}
    code = lambda ns: [f"{n['kind']}:{n['label']}:{n['depth']}" for n in ns]
    assert contain.ordered_match(code([n for n in whole if n["id"] not in gone]), code(whole))


def test_wrong_arguments():
    for bad in ("0", "1.5", "x"):
        with pytest.raises(ValueError):
            contain.share(bad)
    for bad in ("{a", "a}", "{a} b", "<a>>"):
        with pytest.raises(ValueError):
            notation.parse(bad)


def test_collapse_and_normalise(spark):
    twice = model.from_notation(spark, {1: "r: <x: {b, a}, x: {c}, y, y>"})
    from pyspark.sql import functions as F

    union = model.collapse(twice, "union").select(model.paths(F.col("nodes")).alias("p"), F.size("nodes").alias("n")).first()
    assert union.p == ["r", "r/<x>", "r/<x>/a", "r/<x>/b", "r/<x>/c", "r/<y>"] and union.n == 6
    runs = model.collapse(twice, "runs").select(F.size("nodes").alias("n")).first()
    assert runs.n == 7
    sorted_ = model.normalise(model.from_notation(spark, {1: "r: {b, a, b}"})).first().nodes
    assert [n.label for n in sorted_] == ["r", "a", "b"]
    rooted = model.with_root(model.from_notation(spark, {1: "{a, b}"}), "top").first().nodes
    assert rooted[0].label == "top" and rooted[1].depth == 1


@pytest.mark.parametrize("reading", ["tree", "sequence", "ordered"])
def test_quiet_updates_are_exact(spark, reading):
    """Changes that flip nothing: counts shift and the border gains what only new trees hold."""
    from structmine.session import literal_rows

    kinds = "collection:string,source:string,tree_id:bigint,text:string"
    code = {"tree": "r|r/a|r/b", "sequence": "S:r:1|S:a:2,S:b:2", "ordered": "S:r:1|L:a:2|L:b:2"}[reading]
    odd = {"tree": "r|r/a|r/c|r/c/d", "sequence": "S:r:1|S:a:2,S:c:2|S:d:3", "ordered": "S:r:1|L:a:2|L:c:2|L:d:3"}[reading]
    rows = lambda texts: literal_rows(spark, [{"collection": "x", "source": "s", "tree_id": i, "text": t} for i, t in texts.items()], kinds)
    texts = {i: code for i in range(10)}
    before = rows(texts)
    result = mining.mine(evolve.snapshot_shapes(before, reading), "0.6", reading)
    after = rows(texts | {0: odd, 77: odd})
    signed = evolve.signed_shapes(evolve.diff(before, after), reading)
    quiet = maintain.Update(result, signed).quiet()
    assert quiet is not None
    again = maintain.rerun(evolve.snapshot_shapes(after, reading), result)
    assert lattice_of(quiet) == lattice_of(again) and any("c" in k for k in lattice_of(again))
    loud = maintain.apply(quiet, evolve.signed_shapes(evolve.diff(after, rows({i: odd for i in range(9)})), reading), evolve.snapshot_shapes(rows({i: odd for i in range(9)}), reading))
    assert lattice_of(loud) == lattice_of(maintain.rerun(evolve.snapshot_shapes(rows({i: odd for i in range(9)}), reading), result))


def test_depth_and_size_bounds_are_kept_by_updates_and_refused_if_changed(spark, tmp_path):
    from structmine.plans.store import LatticeStore

    texts = {i: "r: {a: {b: {c}}, d}" for i in range(4)}
    before = snapshot(spark, texts)
    result = mining.mine(evolve.snapshot_shapes(before), "0.5", max_depth=2)
    after = snapshot(spark, texts | {9: "r: {a: {b: {c}}, e}"})
    signed = evolve.signed_shapes(evolve.diff(before, after))
    updated = maintain.apply(result, signed, evolve.snapshot_shapes(after))
    assert lattice_of(updated) == lattice_of(mining.mine(evolve.snapshot_shapes(after), "0.5", max_depth=2))
    store = LatticeStore(spark, str(tmp_path))
    assert store.commit(result, "a") == 1 and store.load().max_depth == 2
    assert lattice_of(maintain.apply(store.load(), signed, evolve.snapshot_shapes(after))) == lattice_of(updated)
    with pytest.raises(ValueError):
        store.commit(mining.mine(evolve.snapshot_shapes(after), "0.5"), "b")


def test_net_within_one_tick(spark):
    """Several changes of a tree within a tick, in any order of rows."""
    from structmine.session import literal_rows

    steps = [(1, "modify", "b", "c"), (1, "insert", None, "a"), (1, "modify", "a", "b"), (2, "delete", "y", None), (2, "modify", "x", "y"), (3, "delete", "a", None), (3, "insert", None, "a")]
    rows = [{"collection": "x", "source": "s", "tree_id": t, "op": op, "old_text": o, "new_text": n, "tick": 5, "seq": i} for i, (t, op, o, n) in enumerate(steps)]
    history = literal_rows(spark, rows, "collection:string,source:string,tree_id:bigint,op:string,old_text:string,new_text:string,tick:bigint,seq:bigint")
    got = {r.tree_id: (r.op, r.old_text, r.new_text) for r in evolve.net(history.drop("seq")).collect()}
    assert got == {1: ("insert", None, "c"), 2: ("delete", "x", None)}


def test_joins_beyond_the_size_of_what_is_sent(spark, monkeypatch):
    from structmine import session

    shapes = encode.shapes(model.from_notation(spark, forest_texts(3, 7)), "sequence")
    small = {e: lattice_of(mining.mine(shapes, "0.4", "sequence", e)) for e in ("bitmap", "scan")}
    monkeypatch.setattr(session, "SENT_ROWS", 0)
    assert small == {e: lattice_of(mining.mine(shapes, "0.4", "sequence", e)) for e in ("bitmap", "scan")}


def test_agent_replays_and_reads_touched_buckets_only(spark, tmp_path):
    """A batch that fails before its head is written leaves nothing behind that a replay would double."""
    from pyspark.sql import functions as F

    from structmine.streaming.agent import Agent

    texts = forest_texts(31, 10)
    first, after = snapshot(spark, texts), snapshot(spark, texts | {3: "r: {a, b}", 50: "r: {a}"})
    agent = Agent(spark, str(tmp_path), "0.4")
    agent.start(first)
    rows = after.filter("tree_id IN (3, 50)").withColumns({"tick": F.lit(1).cast("bigint"), "gone": F.lit(False)})
    rows = rows.unionByName(first.filter("tree_id = 4").withColumns({"tick": F.lit(1).cast("bigint"), "gone": F.lit(True)}))
    commit = type(agent.store).commit
    try:
        type(agent.store).commit = lambda *_: (_ for _ in ()).throw(OSError("lost"))
        with pytest.raises(OSError):
            agent.refresh(rows, "b1")
    finally:
        type(agent.store).commit = commit
    assert agent.refresh(rows, "b1") == 2 == agent.refresh(rows, "b1")
    now = after.filter("tree_id <> 4")
    assert sorted(map(tuple, agent.trees().collect())) == sorted(map(tuple, now.collect()))
    assert lattice_of(agent.store.load()) == lattice_of(mining.mine(evolve.snapshot_shapes(now), "0.4"))
    assert spark.read.parquet(f"{tmp_path}/history").count() == 3
