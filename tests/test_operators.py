import random
from collections import Counter, defaultdict
from dataclasses import replace

import pytest
from pyspark.sql import functions as F

from steadyframe.functions.nets import pow2
from steadyframe.operators import aggregate, baselines, compaction, expansion, filters, join, layout, oram, relops, segscan, shuffling, sorting
from steadyframe.operators.layout import POS
from steadyframe.plans import costs

BLOCKS = [1, 2, 4]


def table(spark, rows, schema, blocks, parts=3, **how):
    return layout.load(spark.createDataFrame(rows, schema).repartition(parts), blocks=blocks, **how)


def real(t, *cols):
    return [tuple(r) for r in t.rows(real_only=False).where("_real").orderBy(POS).select(*cols).collect()]


@pytest.mark.parametrize("blocks", BLOCKS)
@pytest.mark.parametrize("n", [0, 1, 2, 3, 33, 300])
def test_loading_fills_blocks(spark, blocks, n):
    t = table(spark, [(i,) for i in range(n)], "k long", blocks, order_by=["k"])
    per = [r["count"] for r in t.df.groupBy(F.spark_partition_id().alias("p")).count().collect()]
    assert per == [t.block_rows] * blocks and real(t, "k") == [(i,) for i in range(n)] and t.n == n


@pytest.mark.parametrize("method", ["columns", "bitonic", "bitonic_striped", "bins", "native"])
@pytest.mark.parametrize("blocks", BLOCKS)
def test_sorts_agree_with_python(spark, method, blocks):
    r = random.Random(blocks)
    rows = [(r.choice([None, 1, 2, 3]), r.choice(["b", "a", None]), i) for i in range(150)]
    t = table(spark, rows, "k int, s string, i long", blocks, order_by=["i"])
    want = sorted(rows, key=lambda x: (x[0] is not None, x[0] or 0, x[1] is not None, x[1] or "", x[2]))
    out = sorting.fixed_sort(t, ["k", "s"], method)
    assert real(out, "k", "s", "i") == want and out.n == t.n and out.sorted_by == ("k", "s")


@pytest.mark.parametrize("blocks", BLOCKS)
def test_scans_of_every_kind(spark, blocks):
    r = random.Random(7)
    rows = [(i, r.randrange(-9, 9) if r.random() > 0.1 else None, int(i > 0 and r.random() > 0.1)) for i in range(200)]
    t = table(spark, rows, "i long, v long, b int", blocks, order_by=["i"])
    scans = [segscan.Scan(f"{k}_{o}_{w}", "v", k, o, w) for k in ("prefix", "suffix", "full") for o in ("sum", "min", "max", "count") for w in (False, True)]
    got = segscan.segscan_many(t, scans, "b").rows().orderBy("i").collect()
    segs, seg = defaultdict(list), -1
    for i, _, b in rows:
        seg += b == 0
        segs[seg].append(i)
    fold = {"sum": lambda x: sum(x), "count": len, "min": lambda x: min(x, default=None), "max": lambda x: max(x, default=None)}
    for members in segs.values():
        for k, i in enumerate(members):
            for s in scans:
                part = members if s.kind == "full" else members[: k + s.with_self] if s.kind == "prefix" else members[k + (not s.with_self) :]
                vals = [rows[j][1] for j in part] if s.op == "count" else [rows[j][1] for j in part if rows[j][1] is not None]
                assert got[i][s.out] == fold[s.op](vals), (i, s)


@pytest.mark.parametrize("blocks", BLOCKS)
def test_a_monoid_that_does_not_commute(spark, blocks):
    t = table(spark, [(i, chr(97 + i % 26), int(i % 11 != 0)) for i in range(90)], "i long, c string, b int", blocks, order_by=["i"])
    joined = segscan.Monoid("", lambda a, b: a + b)
    got = segscan.segscan_many(t, [segscan.Scan("p", "c", "prefix", joined, True), segscan.Scan("f", "c", "full", joined), segscan.Scan("s", "c", "suffix", joined)], "b").rows().collect()
    for r in got:
        lo = r.i // 11 * 11
        hi = min(lo + 11, 90)
        word = "".join(chr(97 + j % 26) for j in range(lo, hi))
        assert (r.p, r.f, r.s) == (word[: r.i - lo + 1], word, word[r.i - lo + 1 :])


def test_node_rules_give_the_printed_totals():
    """Seven rows in an eight-leaf tree; the filler leaf continues the last segment."""
    op = segscan.OPS["sum"]
    d, b = [3, 7, 9, 2, 4, 8, 5], [0, 1, 1, 1, 0, 1, 0]
    leaves = [segscan.Node(v, 0 if t == 0 else v, t == 0, t == 0) for v, t in zip(d, b, strict=True)]
    left, right = segscan.tree_carries(leaves, op)
    assert [0 if t == 0 else x for x, t in zip(left, b, strict=True)] == [0, 3, 10, 19, 0, 4, 0]
    assert right == [18, 11, 2, 0, 8, 0, 0]
    top = leaves[0]
    for x in leaves[1:]:
        top = segscan.node_up(top, x, op)
    assert top.tail == 5


@pytest.mark.parametrize("blocks", BLOCKS)
@pytest.mark.parametrize("share", [0.0, 0.3, 1.0])
@pytest.mark.parametrize("method", ["network", "sort", "native"])
def test_compaction(spark, blocks, share, method):
    r = random.Random(3)
    rows = [(i, r.random() < share, f"s{i}") for i in range(130)]
    t = table(spark, rows, "i long, m boolean, s string", blocks, order_by=["i"])
    out, n = compaction.compact(t, F.col("m"), method=method)
    want = [(i, s) for i, m, s in rows if m]
    assert n == len(want) and [tuple(x) for x in out.df.where((F.col(POS) < n) & F.col("_real")).orderBy(POS).select("i", "s").collect()] == want
    if method != "native":
        assert sorted(real(out, "i")) == [(i,) for i in range(130)]


def test_compaction_at_g2_wants_fixed_widths(spark):
    t = table(spark, [(1, "a")], "i long, s string", 1)
    with pytest.raises(Exception, match="fixed width"):
        compaction.compact(t, F.lit(True), level="G2")[0].rows().collect()


@pytest.mark.parametrize("method", ["network", "stride", "native"])
@pytest.mark.parametrize("blocks", [1, 4])
@pytest.mark.parametrize("counts", [[2, 0, 3, 1], [0, 0, 0], [1] * 70, [200], [0, 50, 0, 0, 60], []])
def test_expansion(spark, method, blocks, counts):
    t = table(spark, list(enumerate(counts)), "i long, m long", blocks, order_by=["i"])
    assert real(expansion.expand_rows(t, "m", method=method), "i") == [(i,) for i, m in enumerate(counts) for _ in range(m)]


def test_spread_to_a_larger_published_size(spark):
    t = table(spark, [(0, 2), (1, 1)], "i long, m long", 2, order_by=["i"])
    out = expansion.spread(t, "m", 50)
    assert out.n == 50 and [(r._pos, r.i) for r in out.df.where("_real").orderBy(POS).collect()] == [(0, 0), (2, 1)]
    with pytest.raises(ValueError):
        expansion.spread(t, "m", 2)


@pytest.mark.parametrize("method", ["bins", "labels", "native"])
def test_shuffles_are_permutations_fixed_by_the_seed(spark, method):
    t = table(spark, [(i,) for i in range(100)], "i long", 4, order_by=["i"])
    a, b, c = (real(shuffling.blind_shuffle(t, s, method), "i") for s in (1, 1, 2))
    assert sorted(a) == [(i,) for i in range(100)] and a == b and a != c


def test_offline_shuffle(spark):
    t = table(spark, [(i,) for i in range(100)], "i long", 2, order_by=["i"])
    p = shuffling.prepare_permutation(t, 5)
    assert sorted(real(shuffling.apply_permutation(t, p), "i")) == [(i,) for i in range(100)]


def test_overflowing_bins_are_met_by_another_seed(spark):
    t = table(spark, [(i,) for i in range(64)], "i long", 4)
    with pytest.raises(shuffling.BinOverflow):
        shuffling.blind_shuffle(t, 1, capacity=1.0, tries=2)


LEFT = [("a", 1), ("a", 2), ("b", 3), (None, 4), ("d", 5), ("a", 6)]
RIGHT = [("a", 10), ("b", 20), ("c", 30), (None, 40), ("a", 50), ("e", 60)]


def inner(left, right):
    return Counter((k, x, y) for k, x in left for k2, y in right if k is not None and k == k2)


@pytest.mark.parametrize("blocks", [1, 2])
@pytest.mark.parametrize(("left", "right"), [(LEFT, RIGHT), ([], RIGHT), (LEFT, []), ([("z", 1)], RIGHT), ([("a", i) for i in range(9)], [("a", i) for i in range(7)])])
def test_many_to_many(spark, blocks, left, right):
    a, b = table(spark, left, "k string, x long", blocks), table(spark, right, "k string, y long", blocks)
    out = join.join_many(a, b, "k")
    want = inner(left, right)
    assert Counter(real(out, "k", "x", "y")) == want and out.n == sum(want.values())


def test_join_padding_and_composite_keys(spark):
    rows0, rows1 = [(1, "p", i) for i in range(3)] + [(2, "p", 9)], [(1, "p", i) for i in range(2)] + [(2, "q", 8)]
    a, b = table(spark, rows0, "k long, s string, x long", 2), table(spark, rows1, "k long, s string, y long", 2)
    for pad, n in (("exact", 6), (("pow", 2), 8), (("pow", 3), 9), ("worst", 12)):
        out = join.join_many(a, b, ["k", "s"], pad=pad)
        assert out.n == n and len(real(out, "x", "y")) == 6 and out.published[-1] == ("join_many", n)
    with pytest.raises(ValueError):
        join.join_many(a, b, ["k", "s"], d_out=5)
    with pytest.raises(ValueError):
        join.join_many(a, a, "k")


@pytest.mark.parametrize("blocks", [1, 2])
def test_foreign_key_join(spark, blocks):
    primary = [(1, "one"), (2, "two"), (3, "three"), (None, "none")]
    foreign = [(2, 1), (1, 2), (2, 3), (9, 4), (None, 5)]
    a, b = table(spark, primary, "k long, name string", blocks), table(spark, foreign, "k long, x long", blocks)
    out = join.join_fk(a, b, "k")
    assert sorted(real(out, "k", "x", "name")) == [(1, 2, "one"), (2, 1, "two"), (2, 3, "two")] and out.n == 5
    filtered = filters.select_rows(a, F.col("name") == "two", truncate=False)
    again = join.join_fk(filtered, b, "k")
    assert sorted(real(again, "k", "x", "name")) == [(2, 1, "two"), (2, 3, "two")] and again.n == 5
    with pytest.raises(ValueError):
        join.join_fk(a, b, "k", validate="check")


@pytest.mark.parametrize("method", ["compact", "shuffle", "sort"])
def test_filters(spark, method):
    rows = [(i, i % 7 if i % 5 else None) for i in range(90)]
    t = table(spark, rows, "i long, v int", 2, order_by=["i"])
    want = [(i,) for i, v in rows if v == 3]
    out = filters.select_rows(t, F.col("v") == 3, method)
    got = real(out, "i")
    assert (sorted(got) if method == "shuffle" else got) == want and out.n == len(want)
    padded = filters.select_rows(t, F.col("v") == 3, pad=("pow", 2))
    assert padded.n == pow2(len(want)) and real(padded, "i") == want
    kept = filters.select_rows(t, F.col("v") == 3, truncate=False)
    assert kept.n == 90 and real(kept, "i") == want


@pytest.mark.parametrize("final", ["compact", "shuffle"])
def test_group_by(spark, final):
    r = random.Random(5)
    rows = [(r.choice([None, 1, 2]), r.choice(["x", "y"]), r.choice([None, 3, 4, 5])) for _ in range(80)]
    t = table(spark, rows, "k long, s string, v long", 2)
    aggs = {"n": ("count", None), "nv": ("count", "v"), "sum": ("sum", "v"), "lo": ("min", "v"), "hi": ("max", "v"), "avg": ("avg", "v"), "d": ("count_distinct", "v")}
    out = aggregate.group_agg(t, ["k", "s"], aggs, final=final)
    by = defaultdict(list)
    for k, s, v in rows:
        by[(k, s)].append(v)
    want = set()
    for key, vs in by.items():
        w = [v for v in vs if v is not None]
        want.add((*key, len(vs), len(w), sum(w) if w else None, min(w, default=None), max(w, default=None), sum(w) / len(w) if w else None, len(set(w))))
    got = real(out, "k", "s", *aggs)
    assert set(got) == want and len(got) == len(want)
    hidden = aggregate.group_agg(t, ["k", "s"], {"n": ("count", None)}, truncate=False)
    assert hidden.n == 80 and len(real(hidden, "k")) == len(want)


def test_group_by_of_dummies_and_of_nothing(spark):
    t = filters.select_rows(table(spark, [(1, 5), (2, 6)], "k long, v long", 1), F.lit(False), truncate=False)
    assert real(aggregate.group_agg(t, ["k"], {"s": ("sum", "v")}), "k") == []
    assert real(aggregate.group_agg(t, [], {"s": ("sum", "v"), "n": ("count", None)}), "s", "n") == [(None, 0)]


def pairs_of(rows0, rows1):
    return sorted((k, x, y) for k, x in rows0 for k1, y in rows1 if k is not None and k == k1)


@pytest.mark.parametrize("blocks", [1, 4])
def test_g2_gives_the_same_rows_and_refuses_what_it_cannot_do(spark, blocks):
    r = random.Random(2)
    rows0 = [(r.choice([None, 1, 2, 3, -4]), float(i)) for i in range(20)]
    rows1 = [(r.choice([None, 1, 2, 5, -4]), i % 2 == 0) for i in range(17)]
    a, b = table(spark, rows0, "k long, x double", blocks), table(spark, rows1, "k long, y boolean", blocks)
    assert sorted(real(join.join_many(a, b, "k", level="G2"), "k", "x", "y")) == pairs_of(rows0, rows1)
    out = aggregate.group_agg(b, ["k"], {"n": ("count", None)}, level="G2")
    assert dict(real(out, "k", "n")) == {k: sum(x == k for x, _ in rows1) for k in {x for x, _ in rows1}}
    primary = table(spark, [(1, 10), (2, 20), (-4, 40)], "k long, p int", blocks)
    assert sorted(real(join.join_fk(primary, b, "k", level="G2"), "k", "p")) == sorted((k, {1: 10, 2: 20, -4: 40}[k]) for k, _ in rows1 if k in (1, 2, -4))
    assert sorted(real(filters.select_rows(a, F.col("x") > 5, level="G2"), "x")) == [(float(i),) for i in range(6, 20)]
    for sort in ("columns", "bitonic", "bitonic_striped"):
        assert [x for (x,) in real(sorting.fixed_sort(a, ["x"], sort, level="G2"), "x")] == [float(i) for i in range(20)]
    with pytest.raises(ValueError, match="G2"):
        filters.select_rows(a, F.col("x") > 5, "shuffle", level="G2")
    with pytest.raises(Exception, match="fixed width"):
        sorting.fixed_sort(table(spark, [("a",)], "s string", 2), ["s"], level="G2").rows().collect()


@pytest.mark.parametrize(("blocks", "block_rows"), [(4, 8), (8, 16), (16, 8)])
def test_columns_of_columns(spark, blocks, block_rows):
    """More blocks than one level of columns allows."""
    r = random.Random(blocks)
    n = blocks * block_rows - 3
    assert sorting.column_count(blocks, block_rows) < blocks and sorting.sort_exchanges(blocks, block_rows) > 4
    rows = [(r.randrange(50) if r.random() > 0.1 else None, i) for i in range(n)]
    t = table(spark, rows, "k long, i long", blocks, block_rows=block_rows, order_by=["i"])
    assert real(sorting.fixed_sort(t, ["k"]), "k", "i") == sorted(rows, key=lambda x: (x[0] is not None, x[0] or 0, x[1]))


def test_two_hops_reach_the_same_tasks(spark):
    t = table(spark, [(i,) for i in range(64)], "i long", 16, block_rows=16, order_by=["i"])
    target = F.pmod(F.col("i") * 7, F.lit(16))
    one, two = layout.Trace(measure=True), layout.Trace(measure=True)
    a = layout.exchange(t.df.where("_real"), 16, target, one, "x").select("i", F.spark_partition_id().alias("p"))
    b = layout.exchange(t.df.where("_real"), 16, target, two, "x", hop_tasks=4).select("i", F.spark_partition_id().alias("p"))
    assert sorted(a.collect()) == sorted(b.collect()) and all(r.p == r.i * 7 % 16 for r in b.collect())
    assert [s[0] for s in two.steps] == ["x hop", "x"]
    # A task sends to at most four others in each hop.
    for _, _, cells in two.steps:
        assert max(len({d for s, d, _ in cells if s == k}) for k in {s for s, _, _ in cells}) <= 4


@pytest.mark.parametrize("bits", range(0, 43))
def test_shapes_pad_little_at_any_size(bits):
    for n in {max(1, (1 << bits) - 1), 1 << bits, (1 << bits) + 1, 3 << max(0, bits - 1)}:
        for parallelism in (1, 8, 4000):
            blocks, rows = layout.shape(n, parallelism)
            assert n <= blocks * rows and (blocks * rows < 2 * n or n < 2 * max(16, layout.FEW_BLOCKS) ** 2)
            assert rows <= layout.BLOCK_ROWS and rows >= blocks
            scale = costs.explain_scale(n, 100, parallelism)
            assert (scale["blocks"], scale["block_rows"]) == (blocks, rows) and scale["exchanges"]["sort"] <= 2 * 18


def test_scans_tell_extreme_values_from_nothing(spark):
    big = (1 << 63) - 1
    t = table(spark, [(0, big), (1, -big), (2, None)], "i long, v long", 2, order_by=["i"])
    own = t.with_columns(_tag=F.lit(0))
    got = segscan.segscan_many(own, [segscan.Scan("a", "v", "full", "min"), segscan.Scan("b", "v", "full", "max")], "_tag").rows().orderBy("i").collect()
    assert [(r.a, r.b) for r in got] == [(big, big), (-big, -big), (None, None)]


@pytest.mark.parametrize("kind", ["prefix", "suffix", "full"])
def test_plain_scans_agree_with_the_tree(spark, kind):
    r = random.Random(3)
    rows = [(i, r.randrange(-9, 9) if r.random() > 0.2 else None, int(i > 0 and r.random() > 0.05)) for i in range(150)]
    t = table(spark, rows, "i long, v long, b int", 4, order_by=["i"])
    for tag in ("b", None):
        for op in ("sum", "count", "min", "max"):
            a, b = ([tuple(x) for x in segscan.segscan(t, "v", tag, kind, op, method=m, with_self=op == "min").rows().select("i", "scan").orderBy("i").collect()] for m in ("tree", "native"))
            assert a == b, (tag, op)


def test_secret_seeds_differ_from_run_to_run(spark):
    t = table(spark, [(i,) for i in range(100)], "i long", 4, order_by=["i"])
    assert real(shuffling.blind_shuffle(t), "i") != real(shuffling.blind_shuffle(t), "i")
    a, b = (real(filters.select_rows(t, F.col("i") % 2 == 0, "shuffle"), "i") for _ in range(2))
    assert a != b and sorted(a) == sorted(b) == [(i,) for i in range(0, 100, 2)]


def test_sequential_forms_are_refused_at_size(spark, monkeypatch):
    monkeypatch.setattr(expansion, "LINEAR_ROWS", 4)
    monkeypatch.setattr(segscan, "LINEAR_ROWS", 4)
    t = table(spark, [(0, 2), (1, 1)], "i long, m long", 2, order_by=["i"])
    with pytest.raises(ValueError, match="refused"):
        expansion.spread(t, "m", method="stride")


def test_baselines_give_the_same_rows(spark):
    a, b = table(spark, LEFT, "k string, x long", 2), table(spark, RIGHT, "k string, y long", 2)
    for moves in ("branching", "masked"):
        assert Counter(real(baselines.sx_join(a, b, "k", moves), "k", "x", "y")) == inner(LEFT, RIGHT)
    rows, n = oram.oi_join(spark.createDataFrame(LEFT[:3], "k string, x long"), spark.createDataFrame(RIGHT, "k string, y long"), "k")
    assert len(rows) == sum(inner(LEFT[:3], RIGHT).values()) and n == len(rows) + len(RIGHT)


def test_index_accesses_look_alike():
    store = oram.TreeStore(64)
    for i in range(64):
        store.access(i, i + 1)
    sizes = set()
    for key in [0, 63, "missing", 5, 5]:
        before = store.touched
        store.access(key)
        sizes.add(store.touched - before)
    assert len(sizes) == 1 and all(store.access(i) == i + 1 for i in range(64))


def test_surrounding_operators(spark):
    a, b = table(spark, LEFT, "k string, x long", 2), table(spark, RIGHT, "k string, y long", 2)
    keys = {k for k, _ in RIGHT if k}
    assert sorted(x for (x,) in real(join.semi_or_anti(a, b, "k"), "x")) == sorted(x for k, x in LEFT if k in keys)
    assert sorted(x for (x,) in real(join.semi_or_anti(a, b, "k", "anti"), "x")) == sorted(x for k, x in LEFT if k not in keys)
    assert len(real(relops.full_outer(a, b, "k"), "x", "y")) == sum(inner(LEFT, RIGHT).values()) + 2 + 3
    top = relops.top(a, ["x"], 2)
    assert real(top, "x") == [(1,), (2,)] and relops.sample(a, 3, 1).n == 3
    with pytest.raises(ValueError):
        sorting.fixed_sort(a, ["k"], "nope")


@pytest.mark.parametrize(("blocks", "pad"), [(1, "exact"), (2, ("pow", 2)), (1, "worst")])
def test_blocks_made_on_demand_are_those_of_the_network(spark, blocks, pad):
    r = random.Random(blocks)
    left = [(r.choice([None, "a", "b", "c", "x"]), r.choice([1, 2]), i) for i in range(40)]
    right = [(r.choice([None, "a", "b", "c", "y"]), r.choice([1, 2, 3]), i) for i in range(50)]
    a, b = table(spark, left, "k string, s int, x long", blocks), table(spark, right, "k string, s int, y long", blocks)
    net, made = (join.join_many(a, b, ["k", "s"], pad=pad, expand=e) for e in ("network", "blocks"))
    cols = (POS, "k", "s", "x", "y")
    assert real(made, *cols) == real(net, *cols) and (made.n, made.published) == (net.n, net.published)
    assert made.rows(real_only=False).count() == made.n and made.df.count() == made.size
    for t in (made, made.cut(20), made.select("k", "x", "y").with_columns(z=F.col("x") + 1)):
        want = net if t.n == net.n else net.cut(20)
        assert Counter((r.k, r.x, r.y) for r in t.rows().collect()) == Counter((r.k, r.x, r.y) for r in want.rows().collect())
    none = join.join_many(table(spark, [], "k string, s int, x long", blocks), b, ["k", "s"], expand="blocks")
    assert none.n == 0 and none.rows().count() == 0
    with pytest.raises(ValueError, match="G2"):
        join.join_many(a, b, ["k", "s"], level="G2", expand="blocks")


@pytest.mark.parametrize(("blocks", "pad"), [(1, "exact"), (2, ("pow", 2)), (1, "worst")])
def test_blocks_made_at_g2_are_those_of_the_network(spark, monkeypatch, blocks, pad):
    monkeypatch.setattr(join, "BLOCK_ROWS", 16)
    monkeypatch.setattr(join, "SIDE_RATIO", 2)
    monkeypatch.setattr(join, "BLIND_ROWS", 64)
    r = random.Random(blocks)
    left = [(r.choice([None, 1, 2, 3, 8]), r.choice([None, i])) for i in range(40)]
    right = [(r.choice([None, 1, 2, 3, 9]), i / 2, i % 3 == 0) for i in range(50)]
    a, b = table(spark, left, "k int, x long", blocks), table(spark, right, "k long, y double, z boolean", blocks)
    net, made = join.join_many(a, b, "k", pad=pad, level="G2", expand="network"), join.join_many(a, b, "k", pad=pad, level="G2")
    cols = (POS, "k", "x", "y", "z")
    assert made.made is not None and made.block_rows <= 64
    assert real(made, *cols) == real(net, *cols) and (made.n, made.published) == (net.n, net.published)
    assert made.rows(real_only=False).count() == made.n and made.df.count() == made.size
    assert Counter(map(tuple, made.rows().collect())) == Counter(map(tuple, net.rows().collect()))
    none = join.join_many(table(spark, [], "k long, x long", blocks), b, "k", level="G2", expand="blocks")
    assert none.n == 0 and none.rows().count() == 0 and none.df.count() == none.size


def test_what_sorts_add_to_rows_is_as_narrow_as_sizes_allow(spark):
    t = layout.stack(table(spark, [(2, 1)], "k long, x long", 1), table(spark, [(1, 2)], "k long, y long", 1))
    kinds = [sorting.with_tie(replace(t, blocks=b, block_rows=1 << 22)).df.schema["_tie"].dataType.typeName() for b in (512, 1024)]
    assert kinds == ["integer", "long"] and t.df.schema["_tid"].dataType.typeName() == "byte"
    assert real(sorting.fixed_sort(t, ["k", "_tid"], level="G2"), "k", "_tid", "x", "y") == [(1, 1, None, 2), (2, 0, 1, None)]


def test_index_takes_more_rows_than_a_model_would():
    store = oram.TreeStore(40_000)
    for i in range(40_000):
        store.access(i, i + 1)
    assert all(store.access(i) == i + 1 for i in range(0, 40_000, 997)) and len(store.stash) < 100


def test_index_trees_of_tasks_give_the_pairs_and_accesses_of_one(spark):
    a, b = spark.createDataFrame(LEFT[:3], "k string, x long"), spark.createDataFrame(RIGHT, "k string, y long")
    rows, n = oram.oi_join(a, b, "k")
    spread, m = oram.oi_join_spread(a, b, "k")
    assert n == m and Counter((x[0], x[1], y[1]) for x, y in rows) == Counter(map(tuple, spread.select("k", "x", "y").collect()))


def test_index_filter_has_no_row_limit(spark):
    t = spark.range(33_000).select("id", (F.col("id") % 3000).alias("k"))
    rows, n = oram.oi_filter(t, "k", 5)
    assert sorted(r[0] for r in rows) == list(range(5, 33_000, 3000)) and n == 12


def test_index_join_has_no_match_for_null_keys(spark):
    a, b = spark.createDataFrame([(None, 1), ("a", 2)], "k string, x long"), spark.createDataFrame([(None, 3), ("a", 4)], "k string, y long")
    rows, n = oram.oi_join(a, b, "k")
    assert [(x[1], y[1]) for x, y in rows] == [(2, 4)] and n == 3


def test_baselines_go_from_block_to_block_beyond_one_task(spark, monkeypatch):
    for m in (expansion, segscan, baselines):
        monkeypatch.setattr(m, "LINEAR_ROWS", 4)
    a, b = table(spark, LEFT, "k string, x long", 2), table(spark, RIGHT, "k string, y long", 2)
    assert Counter(real(baselines.sx_join(a, b, "k", "masked"), "k", "x", "y")) == inner(LEFT, RIGHT)
    rows = [(i % 7, i) for i in range(90)]
    t = table(spark, rows, "k long, v long", 4)
    assert sorted(real(baselines.ss_group(t, ["k"], "s", "sum", "v"), "k", "s")) == [(k, sum(range(k, 90, 7))) for k in range(7)]
    primary = table(spark, [(k, 10 * k) for k in range(5)], "k long, p long", 2)
    assert sorted(real(baselines.ss_fk_join(primary, t, "k"), "k", "v", "p")) == sorted((k, v, 10 * k) for k, v in rows if k < 5)


@pytest.mark.parametrize("blocks", BLOCKS)
def test_strides_by_blocks_reach_every_slot(spark, monkeypatch, blocks):
    monkeypatch.setattr(expansion, "LINEAR_ROWS", 4)
    r = random.Random(blocks)
    rows = [(i, r.choice([0, 1, 2, 9])) for i in range(60)]
    got = real(expansion.spread(table(spark, rows, "i long, m long", blocks, order_by=["i"]), "m", method="strides"), POS, "i")
    want, at = [], 0
    for i, m in rows:
        want += [(at, i)] if m else []
        at += m
    assert got == want


def test_large_narrow_tables_are_joined_from_whole_sides_without_a_sort(spark, monkeypatch):
    monkeypatch.setattr(join, "BLOCK_ROWS", 16)
    monkeypatch.setattr(join, "SIDE_ROWS", 8)
    left = [(k, i) for i, k in enumerate([1.0, 0.0, -0.0, float("nan"), None, 1.0] * 6)]
    right = [(k, i) for i, k in enumerate([-0.0, 1.0, None, float("nan"), 7.0] * 8)]
    a, b = table(spark, left, "k double, x long", 2), table(spark, right, "k double, y long", 2)
    assert join.by_blocks(a.n, b.n, a.n * b.n) and join.narrow(a)
    monkeypatch.setattr(join, "SIDE_RATIO", 2)
    made = join.join_many(a, b, "k")
    assert made.made is not None and "sort" not in {s[0] for s in made.trace.steps}
    net = join.join_many(a, b, "k", expand="network")
    assert real(made, POS, "x", "y") == real(net, POS, "x", "y") and made.n == net.n == 12 * 8 + 12 * 8
    assert not join.narrow(table(spark, [("a", 1)], "k string, x long", 1))


def test_foreign_keys_are_looked_up_in_a_whole_primary_table(spark, monkeypatch):
    monkeypatch.setattr(join, "BLOCK_ROWS", 16)
    r = random.Random(4)
    primary = [(k, s, f"{k}{s}") for k in (1, 2, None, 5) for s in ("a", "b", None)]
    foreign = [(r.choice([1, 2, 3, None]), r.choice(["a", "b", "c", None]), i) for i in range(60)]
    p, f = table(spark, primary, "k int, s string, v string", 1), table(spark, foreign, "k int, s string, i long", 2)
    p = p.with_columns(_real=F.col("_real") & (F.coalesce("v", F.lit("")) != "2a"))
    assert join.by_lookup(p, f, ["k", "s"])
    whole = join.join_fk(p, f, ["k", "s"])
    assert whole.trace.steps[-1][0] == "to all" and "sort" not in {s[0] for s in whole.trace.steps}
    net = join.join_fk(p, f, ["k", "s"], method="network")
    assert sorted(real(whole, "i", "k", "s", "v")) == sorted(real(net, "i", "k", "s", "v")) != []
    assert (whole.n, whole.published[-1]) == (net.n, net.published[-1]) and whole.rows(real_only=False).count() == 60
    none = join.join_fk(table(spark, [], "k int, s string, v string", 1), f, ["k", "s"])
    assert none.rows().count() == 0 and none.n == 60
    with pytest.raises(ValueError, match="G2"):
        join.join_fk(p, f, ["k", "s"], level="G2", method="whole")


@pytest.mark.parametrize("ways", [2, 4, 16])
def test_bins_of_several_ways_give_the_same_rows(spark, monkeypatch, ways):
    monkeypatch.setattr(shuffling, "WAYS", ways)
    monkeypatch.setattr(shuffling, "WAY_ROWS", 16)
    t = table(spark, [(i * 7919 % 4096,) for i in range(4096)], "i long", 8)
    assert [layer for layer, _ in shuffling.bin_layers(8, 512)] == {2: [1, 2, 4], 4: [1, 4], 16: [1]}[ways]
    t.trace.measure = True
    out = sorting.fixed_sort(t, ["i"], "bins", seed=5)
    assert [r["i"] for r in out.rows(real_only=False).orderBy("_pos").collect()] == list(range(4096))
    # Every task sends as much to each of its ways, and rows meet no other exchange before the sort.
    cells = [s[2] for s in t.trace.steps if str(s[0]).startswith("layer")]
    assert len(cells) == len(shuffling.bin_layers(8, 512)) and all(len({n for _, _, n in c}) == 1 for c in cells)


def test_tasks_hand_rows_on_in_small_batches(spark, monkeypatch):
    monkeypatch.setattr(layout, "BATCH_ROWS", 8)
    t = table(spark, [(i,) for i in range(64)], "i long", 1, order_by=["i"])
    assert [b.num_rows for b in layout.block_batches(layout._in_order(t.df.toArrow()))] == [8] * 8


def test_blocks_and_stripes_are_put_in_order():
    import pyarrow as pa

    for places in ([3, 1, 2, 0], [7, 5, 6], [9, 1, 5], [2, 2, 1], []):
        x = layout._in_order(pa.table({POS: pa.array(places, pa.int64()), "v": pa.array([10 * p for p in places], pa.int64())}))
        assert x.column(POS).to_pylist() == sorted(places) and x.column("v").to_pylist() == [10 * p for p in sorted(places)]
