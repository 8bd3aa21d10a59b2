"""Worked examples, definitions against brute force, and what the methods promise."""

import random
from itertools import combinations

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from twigmine.engine import PatternEngine
from twigmine.functions.encoding import decode, difference, drop_each_leaf, encode, join_pair
from twigmine.functions.inclusion import Tester, align, covers, label_le
from twigmine.functions.parser import parse_text
from twigmine.guides import G8, G11, G67, G98, Guide
from twigmine.operators import mining
from twigmine.operators.cache import Cache
from twigmine.operators.candidates import candidates, level_one, sibling_join, tail_append
from twigmine.plans.queries import prepared_queries
from twigmine.sources.logs import order_log


def trees(spark, rows):
    return spark.createDataFrame([(r,) for r in rows], "nodes array<int>")


def test_guides_have_the_published_shape():
    shape = [(g.size, max(g.depth), sum(x == "//" for x in g.labels), max(map(len, g.children.values()))) for g in (G11, G67, G98)]
    assert shape == [(11, 5, 0, 4), (67, 6, 0, 9), (98, 8, 13, 12)]
    assert (G8.count_subtrees(), G11.count_subtrees(), G67.count_subtrees()) == (60, 156, 339556508928)


@pytest.mark.parametrize("nodes,text", [([1, 2, 3, 8], "1,2,-1,3,-1,8,-1"), ([1, 2, 3, 4, 5], "1,2,-1,3,4,-1,5,-1,-1"), ([1, 2, 3, 4, 8], "1,2,-1,3,4,-1,-1,8,-1"), ([1, 3, 6, 7], "1,3,-1,6,7,-1,-1")])
def test_worked_encodings(spark, nodes, text):
    row = trees(spark, [nodes]).select(F.array_join(encode(F.col("nodes"), G8), ",").alias("e"), decode(encode(F.col("nodes"), G8)).alias("d")).first()
    assert (row.e, row.d) == (text, nodes)


def test_worked_joins_and_class(spark):
    members = trees(spark, [[1, 2, 3, x] for x in (4, 5, 6, 8)])
    joined = sibling_join(members).select("nodes", difference(F.col("left"), F.col("right"), G8).alias("d")).collect()
    assert {tuple(r.nodes): r.d for r in joined} == {(1, 2, 3, 4, 5): 1, (1, 2, 3, 4, 6): 2, (1, 2, 3, 4, 8): 2, (1, 2, 3, 5, 6): 2, (1, 2, 3, 5, 8): 2, (1, 2, 3, 6, 8): 1}
    assert sorted(r.nodes[-1] for r in tail_append(trees(spark, [[1, 2, 3]]), G8).collect()) == [4, 5, 6, 8]
    row = trees(spark, [[1, 3, 6, 7]]).select(drop_each_leaf(F.col("nodes"), G8).alias("p"), join_pair(F.array(F.lit(1), F.lit(3)), F.array(F.lit(1), F.lit(6), F.lit(7))).alias("j")).first()
    assert [1, 6, 7] in row.p and row.j == [1, 3, 6, 7]


def test_classes_build_everything_once(spark):
    level, sizes = level_one(spark, G8), []
    while rows := level.collect():
        made = [tuple(r.nodes) for r in rows]
        assert len(made) == len(set(made))
        sizes.append(len(made))
        level = candidates(trees(spark, [list(x) for x in made]), G8).select("nodes")
    assert sizes == [4, 9, 14, 15, 11, 5, 1]


BOOK = Guide.from_paths([("book", "section", "title"), ("book", "section", "image"), ("book", "//", "title"), ("book", "//", "image"), ("book", "author", "name")])


def at(*paths):
    return sorted({i for i in range(1, BOOK.size + 1) if any(BOOK.path(i) == list(p[:n]) for p in paths for n in range(1, len(p) + 1))})


def test_inclusion_cases():
    printed, witness = Tester(BOOK, "printed"), Tester(BOOK)
    wide = at(("book", "//", "title"), ("book", "//", "image"), ("book", "author"))
    assert printed(at(("book", "section", "image"), ("book", "author")), wide)
    assert not set(at(("book", "section", "image"))) <= set(wide)
    short, long = at(("book", "author")), at(("book", "author", "name"))
    assert not printed(short, long) and witness(short, long)
    both = at(("book", "section", "title"), ("book", "section", "image"))
    split = at(("book", "section", "title"), ("book", "//", "image"))
    assert not witness(both, split)
    inside = {a for q in split if not any(BOOK.parent(x) == q for x in split) for a in covers(BOOK)[q]}
    assert set(both) <= inside  # each leaf chain is included, the whole is not
    tail = Guide.from_paths([("b", "s", "i"), ("b", "//")])
    t = Tester(tail, "printed")
    number = {tuple(tail.path(i)): i for i in range(1, tail.size + 1)}
    slashes = [number["b",], number["b", "//"]]
    assert t([number["b",], number["b", "s"]], slashes) and not t([number["b",], number["b", "s"], number["b", "s", "i"]], slashes)


def test_labels():
    assert label_le("a", "*") and label_le("a", "//") and label_le("*", "//") and not label_le("//", "*") and not label_le("*", "a")


def random_guide(rng, n):
    while True:
        parents, stack, labels = [0], [1], ["r"]
        for i in range(2, n + 1):
            stack = stack[: rng.randrange(len(stack)) + 1]
            parents.append(stack[-1])
            stack.append(i)
            taken = {labels[j] for j in range(1, i - 1) if parents[j] == parents[-1]}
            free = [x for x in ("a", "b", "c", "*", "//") if x not in taken and not (x == "//" and labels[parents[-1] - 1] == "//")]
            labels.append(rng.choice(free) if free else "")
        if "" not in labels:
            return Guide(tuple(parents), tuple(labels))


@pytest.mark.parametrize("seed", range(25))
def test_witness_is_the_least_closed_relaxation(seed):
    rng = random.Random(seed)
    guide = random_guide(rng, rng.randint(3, 7))
    subs = [guide.unrank(r) for r in range(min(guide.count_subtrees(), 100))]
    if len(subs) < guide.count_subtrees():
        return
    witness, printed = Tester(guide), Tester(guide, "printed")
    for pattern in rng.sample(subs, min(5, len(subs))):
        as_printed = {tuple(s): printed(s, pattern) for s in subs}
        held = {a for q in pattern if not any(guide.parent(x) == q for x in pattern) for a in covers(guide)[q]}
        for s in subs:
            assert witness(s, pattern) == any(ok for t, ok in as_printed.items() if set(s) <= set(t))
        for a in range(1, guide.size + 1):
            assert witness(guide.ancestors(a), pattern) == (a in held)


def test_cover_sizes():
    assert sum(map(len, covers(G98, "printed").values())) == 179
    assert {(a, q) for a, q, _ in align(G67)} == {(i, i) for i in range(1, 68)}


def brute(patterns, guide, least):
    out = {}
    for s in (guide.unrank(r) for r in range(guide.count_subtrees())):
        n = sum(set(s) <= set(p) for p in patterns)
        if len(s) > 1 and n >= least:
            out[tuple(s)] = n
    return out


@settings(max_examples=4, deadline=None)
@given(st.lists(st.integers(0, 59), min_size=1, max_size=25))
def test_miners_equal_brute_force(spark, ranks):
    patterns = [G8.unrank(r) for r in ranks]
    log = spark.createDataFrame(list(enumerate(patterns)), "tid bigint, nodes array<int>")
    want = brute(patterns, G8, mining.min_count("0.3", len(patterns)))
    for name in ("by_class", "exhaustive", "chain_test", "every_candidate", "partitioned"):
        got = mining.ALGORITHMS[name](log, G8, "0.3").frequent.collect()
        assert {tuple(r.nodes): r.freq for r in got} == want, name


def test_chain_test_needs_fewer_tests(spark, small):
    log = order_log(spark, small)
    ours, base = mining.mine_chain_test(log, G11, "0.1"), mining.mine_every_candidate(log, G11, "0.1")
    assert sum(x[4] for x in ours.levels) < sum(x[4] for x in base.levels) / 3
    by_size = {}
    for r in ours.frequent.collect():
        by_size[r.k] = by_size.get(r.k, 0) + 1
    assert by_size == {1: 4, 2: 9, 3: 16, 4: 21, 5: 17, 6: 5}


def test_support_example(spark):
    log = spark.createDataFrame([(1, [1, 2, 3, 4]), (2, [1, 2, 3, 4, 8]), (3, [1, 6])], "tid bigint, nodes array<int>")
    rows = {tuple(r.nodes): (r.freq, r.support) for r in mining.mine_by_class(log, G8, "0.5").frequent.collect()}
    assert rows[(1, 2, 3, 4)] == (2, round(2 / 3, 6))


def test_hand_trace():
    c = Cache("pattern_lru", 3)
    f = lambda key, frequent: c.ask([key], "", [key], 1, 1, frequent)
    assert [f(1, True), f(2, False), f(3, True)] == [(False, 0)] * 3
    assert f(4, False) == (False, 1) and not any(2 in k[0] for k in c.entries)
    assert f(1, True) == (True, 0)
    assert f(2, False) == (False, 1) and not any(4 in k[0] for k in c.entries)


@settings(max_examples=60, deadline=None)
@given(st.sampled_from(["lru", "mru", "pattern_lru", "pattern_mru", "none"]), st.integers(1, 12), st.lists(st.tuples(st.integers(1, 6), st.integers(1, 4), st.booleans()), max_size=40))
def test_cache_invariants(policy, capacity, asks):
    c, flags = Cache(policy, capacity), {}
    for key, size, frequent in asks:
        frequent = flags.setdefault(key, frequent)
        before = {k: e["frequent"] for k, e in c.entries.items()}
        c.ask([key], "", [key], size, 1, frequent)
        assert 0 <= c.used <= capacity and c.used == sum(e["size"] for e in c.entries.values())
        gone = [before[k] for k in before if k not in c.entries]
        if policy.startswith("pattern") and any(gone):
            assert not any(not e for k, e in before.items() if k in c.entries)
    if policy == "none":
        assert not c.entries


def test_policies_agree_with_reuse_distance(spark, small):
    from twigmine.operators.cache import lru_hits_by_distance, simulate

    q = prepared_queries(spark, small).withColumn("size", F.lit(1).cast("long")).withColumn("nodes", F.array((F.crc32(F.array_join("nodes", "-").cast("binary")) % 1000000).cast("int")))
    trace = {r.seq: r.hit for r in simulate(q, [("lru", 15, 1000)]).collect()}
    assert trace == {r.seq: r.hit for r in lru_hits_by_distance(q, 15).collect()}


def test_pattern_aware_caching_saves_more(spark, small):
    from twigmine.plans.queries import QUERIES

    csr = {r.policy: r.csr for r in QUERIES["csr"](spark, small).collect()}
    assert csr["none"] == 0 and csr["pattern_lru"] > csr["lru"]


def test_parser():
    paths, preds = parse_text('ship[flag="N O", built="1911"]//deck[crew="7"]')
    assert ["ship", "//", "deck", "crew"] in paths and preds == {"ship.flag": "N O", "ship.built": "1911", "ship.//.deck.crew": "7"}
    for bad in ("a[b", "", "a]b", "a$"):
        with pytest.raises(ValueError):
            parse_text(bad)


def test_unrank_is_a_bijection():
    seen = {tuple(G8.unrank(r)) for r in range(60)}
    assert len(seen) == 60 and all(all(G8.parent(x) in s or x == 1 for x in s) for s in seen)
    assert all(set(a) != set(b) for a, b in combinations(sorted(seen)[:10], 2))


def test_engine(spark, small):
    engine = PatternEngine(spark)
    log, guide = engine.log("conv", small)
    run = engine.mine(log, guide, "0.2", "covered")
    engine.register(guide, log, run.frequent)
    assert spark.sql("SELECT count(*) FROM frequent").first()[0] == run.frequent.count()
    assert spark.sql("SELECT count(*) FROM log_dict, LATERAL rooted_subtrees(nodes)").first()[0] > 0
    assert spark.sql("SELECT pattern_includes(array(1), array(1, 2))").first()[0]
    per = engine.mine_each(log.withColumn("user", F.col("tid") % 2), guide, "0.5", "user")
    assert {r.user for r in per.collect()} == {0, 1}
