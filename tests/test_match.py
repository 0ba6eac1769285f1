"""Strategies and algorithms on Spark against each other, plans, the index on disk, and streams."""

from __future__ import annotations

from random import Random

import numpy as np
import pytest
from pyspark.sql import functions as F

from tests.test_kernel import random_document, random_tree
from treematch.kernel.api import match
from treematch.kernel.cursor import Postings
from treematch.operators import TreeIndex, explain_match, match_moves, plan_costs, twig_anti, twig_exists, twig_match
from treematch.operators.match import _islands, _related, moves_by_shape, rows_of_key, shape_key, shapes_of
from treematch.operators.reduce import core_of, reduced
from treematch.parse import parse_path
from treematch.plans import operator_queries, oracles, workloads
from treematch.sources import corpus
from treematch.sources.corpora import trade_parts, trade_tree
from treematch.tree import QueryTree, UnsupportedPattern

SF = "/root/testdata/sf0.001"


def tuples(df):
    return sorted(map(str, df.collect()))


@pytest.mark.parametrize(
    ("name", "path", "extract"),
    [
        ("page", "//p//b", "all"), ("page", "//ul/li[a]", "last"), ("page", '//article//p["the" or "of"]', "last"), ("trade", '//order[item/returnflag = "R" and item]', "last"),
        ("nation", '//nation//customer[mktsegment = "BUILDING"]', "all"), ("nation", "//nation[.//item]", "last"), ("chain", "//a//b[c or d]", "all"), ("chain", "//a[b/c]//d", "last"), ("dialog", "//conv[turn/line]", ()),
    ],
)
def test_strategies_agree(spark, name, path, extract):
    idx, tree = TreeIndex(corpus(spark, SF, name)), parse_path(path, extract)
    kernel = tuples(twig_match(idx, tree, strategy="kernel"))
    assert kernel
    assert tuples(twig_match(idx, tree, strategy="hybrid")) == kernel
    assert tuples(twig_match(idx, tree, strategy="relational")) == kernel
    for algo in ("edge_repair", "local_seek", "local_step"):
        assert tuples(twig_match(idx, tree, algo=algo, strategy="kernel")) == kernel
    assert tuples(twig_match(idx, tree, policy="max_gap", ancestor_seek=True, prefilter=True)) == kernel


def test_counts_exists_anti(spark):
    idx, tree = TreeIndex(corpus(spark, SF, "trade")), parse_path("//order//item", "all")
    assert twig_match(idx, tree, count_only=True).agg(F.sum("matches")).first()[0] == 6000
    assert twig_match(idx, tree, count_only=True, strategy="relational").agg(F.sum("matches")).first()[0] == 6000
    assert twig_exists(idx, tree).count() == twig_match(idx, tree).select("doc_id").distinct().count()
    assert twig_anti(idx, parse_path("//order[.//item]"), "elem:order").count() == 27
    assert twig_match(idx, parse_path("//order//nothing", "all")).count() == 0


def test_moves_follow_shapes():
    """Positions squeezed by `shapes_of` give the moves of the real ones, for every algorithm."""
    rng = Random(5)
    for _ in range(150):
        root, lists = random_tree(rng, "abc", rng.randint(2, 6), rng.random() < 0.5, rng.random() < 0.6), random_document(rng, "abc", 6)
        own = [f.name for f in QueryTree(root).nodes]
        tree = QueryTree(root, None if rng.random() < 0.5 else tuple(rng.sample(own, rng.randint(0, len(own)))))
        names = sorted(lists)
        at = {x: i for i, x in enumerate(sorted({p for n in names for p in (*lists[n].begin, *lists[n].end)}))}
        far = np.cumsum([rng.choice((1, 1, 2, 3, 40, 1000)) for _ in at])
        wide = {n: [[int(far[at[p]]) for p in c] for c in (lists[n].begin, lists[n].end)] for n in names}
        sizes = [len(wide[n][0]) for n in names]
        flat = {c: np.array([p for n in names for p in wide[n][i]], np.int64) for i, c in enumerate(("begin", "end"))}
        begin, end = (x.tolist() for x in shapes_of(flat, np.array([0]), sum(sizes), 2 * len(tree.flat) + 4))
        assert max(end, default=0) <= (2 * len(tree.flat) + 4) * 2 * max(sum(sizes), 1)
        close = {n: (begin[sum(sizes[:i]) :][: sizes[i]], end[sum(sizes[:i]) :][: sizes[i]]) for i, n in enumerate(names)}
        for algo in ("virtual", "edge_repair", "pair_repair", "local_seek", "local_step"):
            counts = []
            for columns in (wide, close):
                state = match(tree, {n: Postings(*columns[n], [0] * len(columns[n][0]), [0] * len(columns[n][0]), list(range(len(columns[n][0])))) for n in names}, algo, enumerated=False)
                list(state[0])
                counts.append({k: vars(m) for k, m in state[1].moves().items()})
            assert counts[0] == counts[1], (algo, tree)


def test_runs_that_look_alike_share_their_tuples():
    """`_related` rows have the tuples of the real ones; where a run lies makes no difference, and runs may be cut between islands."""
    rng = Random(6)
    for _ in range(150):
        root, lists = random_tree(rng, "abc", rng.randint(2, 5), rng.random() < 0.7, rng.random() < 0.6), random_document(rng, "abc", 6)
        tree = QueryTree(root)
        names = sorted(lists)
        rows = sorted((x[0], i, *x[1:]) for i, t in enumerate(names) for x in zip(lists[t].begin, lists[t].end, lists[t].parent, strict=True))
        if not rows:
            continue
        begin, bit, end, parent = (np.array(x, np.int64) for x in zip(*rows, strict=True))
        both = {"lists": np.tile(1 << bit, 2), "begin": np.append(begin, begin + 977), "end": np.append(end, end + 977), "parent_begin": np.append(parent, np.where(parent > 0, parent + 977, 0))}
        n = len(rows)
        like = _related(both, np.array([0, n]), 2 * n, 2 * len(tree.flat) + 4)
        assert (like[:n] == like[n:]).all()

        def found(columns, a, b, tree=tree, names=names):
            at = {t: [i for i in range(a, b) if columns[0][i] >> k & 1] for k, t in enumerate(names)}
            own = {t: Postings(*[[int(c[i]) for i in at[t]] for c in columns[1:3]], [0] * len(at[t]), [int(columns[3][i]) for i in at[t]], at[t]) for t in names}
            return sorted(match(tree, own)[0], key=str)

        real = [x[:n] for x in both.values()]
        assert found(like[:n].T, 0, n) == found(real, 0, n)
        if root.token in names and not any(f.kind == "or" for f in tree.flat):
            starts = [*_islands({k: x[:n] for k, x in both.items()}, np.array([0]), n, names.index(root.token)).tolist(), n]
            assert sorted((t for a, b in zip(starts, starts[1:], strict=False) for t in found(real, a, b)), key=str) == found(real, 0, n)


def test_a_worker_keeps_its_tuples_from_task_to_task(monkeypatch):
    """The second task of a worker runs no kernel for runs that the first one had; another pattern's tuples are never taken; no more than FOUND_BYTES stays."""
    import pyarrow as pa

    from treematch.operators import match as operator

    class Rows:
        sparkSession = None  # noqa: N815

        def mapInArrow(self, fn, schema):  # noqa: N802
            self.fn = fn
            return self

    ran = []
    monkeypatch.setattr(operator, "ship", lambda spark: None)
    monkeypatch.setattr(operator, "match", lambda *a, **b: ran.append(1) or match(*a, **b))
    monkeypatch.setattr(operator, "_FOUND", operator.Found())
    tree, other = parse_path("//a//b", "all"), parse_path("//a//b", ("b",))

    def task(tree, docs):
        rows = [(d, 1, *x) for d in docs for x in ((1, 1, 30 + d, 1, 0, f"{d}/a"), (2, 2, 2, 2, 1, f"{d}/b"), *[(2, 4 + i, 4 + i, 2, 1, f"{d}/b{i}") for i in range(d % 3)])]
        names = ("doc_id", "number", "lists", "begin", "end", "level", "parent_begin", "node_key")
        kernel = operator._kernel(Rows(), tree, "virtual", {"policy": "top_down"}, False, 1)
        out = pa.Table.from_batches(kernel.fn([pa.table(dict(zip(names, zip(*rows, strict=True), strict=True))).to_batches()[0]]))
        return [(r["doc_id"], *(r[n]["node_key"] for n in out.column_names[1:])) for r in out.to_pylist()]

    wanted = [(d, f"{d}/a", f"{d}/b{x}") for d in range(6) for x in ("", *range(d % 3))]
    assert sorted(task(tree, range(6))) == sorted(wanted)
    assert len(ran) == 3
    assert sorted(task(tree, range(6))) == sorted(wanted)
    assert len(ran) == 3
    assert sorted(task(other, range(6))) == sorted((d, b) for d, _, b in wanted)
    assert len(ran) == 6
    monkeypatch.setattr(operator, "FOUND_BYTES", 500)
    assert sorted(task(tree, range(6))) == sorted(wanted)
    assert operator._FOUND.size <= 500 and len(operator._FOUND.known) == 1


def test_strategies_are_compared_on_named_lists_without_an_exchange(spark):
    """What c08 stores of the trade tables are the lists its patterns name; relational reduction takes a stored document where it lies."""
    tree = workloads.pattern("w01_or_trade")[1]
    tokens = sorted(tree.tokens)
    idx = workloads.lists_of(spark, SF, "trade", tokens, keys=True)
    assert idx.lists(tokens).count() > 0
    assert plan_of(twig_match(idx, tree, strategy="relational").select("doc_id")).count("Exchange") <= 1  # of `distinct`
    assert tuples(twig_match(idx, tree, strategy="relational")) == tuples(twig_match(idx, tree))


def test_strategies_that_differ_are_told(spark, monkeypatch):
    """c08 groups tuples as numbers and writes those that a strategy lacks as text."""
    monkeypatch.setattr(operator_queries, "AGREEING", ("w12_child_trade",))
    every = {r.orderkey for r in operator_queries.run_pattern(spark, SF, "w12_child_trade").collect()}
    assert operator_queries.c08_strategies_agree(spark, SF).count() == 0

    def lame(idx, tree, strategy):
        found = twig_match(idx, tree, strategy=strategy)
        return found if strategy != "kernel" else found.filter("order.node_key % 2 = 0")

    monkeypatch.setattr(operator_queries, "twig_match", lame)
    odd = {tuple(r) for r in operator_queries.c08_strategies_agree(spark, SF).collect()}
    assert odd == {("w12_child_trade", f'{{"orderkey":{k}}}', 2) for k in every if k % 2}


def test_nations_are_stored_where_their_customers_lie(spark, tmp_path):
    """No posting of a nation is exchanged, neither to store it over a stored trade index nor to match it; pages hold differences."""
    import pyarrow.parquet as pq

    workloads.index_of(spark, SF, "trade")
    idx = workloads.index_of(spark, SF, "nation")
    assert idx.bucketed
    tree = workloads.pattern("w04_levels4")[1]
    found = twig_match(idx, tree)
    assert plan_costs(found).exchanges <= 3  # the spine's two, and that of `distinct`
    assert tuples(found) == tuples(twig_match(TreeIndex(corpus(spark, SF, "nation")), tree))
    assert idx.postings.select("segment").distinct().count() > 100
    TreeIndex(idx.postings).write(str(tmp_path / "n"), shards=1)
    for path in (idx.path.removeprefix("file:"), str(tmp_path / "n")):
        files = pq.ParquetDataset(path).fragments
        used = {e for f in files for g in range(f.metadata.num_row_groups) for c in range(f.metadata.num_columns) for e in f.metadata.row_group(g).column(c).encodings}
        assert used & {"DELTA_BINARY_PACKED", "RLE_DICTIONARY"}
        assert "PLAIN_DICTIONARY" not in used


def test_shapes_are_counted_side_by_side(monkeypatch):
    """Documents that all differ take the steps of a kernel together: each has the moves that it has alone, and no kernel runs for it."""
    from treematch.kernel import lockstep
    from treematch.operators import match as operator

    rng, algos, counted = Random(11), lockstep.ALGORITHMS, 0
    monkeypatch.setattr(lockstep, "FEW", 0)
    for _ in range(120):
        root = random_tree(rng, "abc", rng.randint(2, 6), rng.random() < 0.3, rng.random() < 0.6)
        names = [f.name for f in QueryTree(root).nodes]
        tree = QueryTree(root, None if rng.random() < 0.7 else tuple(rng.sample(names, rng.randint(0, len(names)))))
        keys, wanted = [], {a: [] for a in algos}
        for _ in range(12):
            lists = {t: x for t, x in random_document(rng, "abc", 7).items() if t in tree.tokens}
            rows = sorted((b, e, 1 << tree.tokens.index(t)) for t, x in lists.items() for b, e in zip(x.begin, x.end, strict=True))
            if not rows:
                continue
            keys.append(shape_key(np.array([(bit, b, e) for b, e, bit in rows])))
            for algo in algos:
                found, state = match(tree, lists, algo, enumerated=False)
                list(found)
                wanted[algo].append([sum(getattr(m, k) for m in state.moves().values()) for k in operator.MOVES[:-1]])
        with monkeypatch.context() as m:
            if together := all(lockstep.supports(tree, a) for a in algos):
                m.setattr(operator, "match", None)
            found = operator._moves_of_shapes(keys, tree, algos, "top_down", {"ancestor_seek": False}) if keys else {}
        counted += together
        for algo, counts in found.items():
            assert counts.tolist() == wanted[algo], (algo, tree)
    assert counted > 20
    wide = np.array([[1, 1, 1 << 20], [2, 2, 3]])
    rows, sizes = operator.rows_of_keys([shape_key(wide[1:]), shape_key(wide), shape_key(wide[1:])])
    assert rows.tolist() == [wide[1].tolist(), *wide.tolist(), wide[1].tolist()] and sizes.tolist() == [1, 2, 1]


@pytest.mark.parametrize(("source", "tokens"), [("prose", ["elem:doc", "elem:line", "word:the", "pair:@lang=en"]), ("dialog", ["elem:turn", "pair:@role=user", "word:of"]), ("page", ["elem:article", "elem:p", "word:the"])])
def test_named_lists_of_texts_alone_are_stored(spark, source, tokens):
    """Of texts too only the named lists are exchanged and stored, with the places they have in the whole."""
    idx = workloads.lists_of(spark, SF, source, tokens, keys=True)
    assert sorted(idx.postings.collect()) == sorted(corpus(spark, SF, source).filter(F.col("token").isin(tokens)).collect())


def test_moves_by_shape(spark):
    """One pass for several patterns gives what each gives alone, also over lists kept without keys, and in segments; kernels run once for each shape."""
    algos = ("virtual", "edge_repair", "pair_repair", "local_seek", "local_step")
    names = ("w04_levels2", "w02_twig_trade", "w03_chain_trade", "w04_levels4")
    found = {(r["query"], r.algo): tuple(r)[2:] for r in workloads._summed(workloads._move_counts(spark, SF, names, algos)).collect()}
    for name in names:
        source, tree = workloads.pattern(name)
        each = match_moves(TreeIndex(corpus(spark, SF, source)), tree, extract="all", algos=algos).groupBy("algo").agg(*[F.sum(k) for k in workloads.COUNTS])
        for r in each.collect():
            assert found.pop((name, r.algo)) == tuple(r)[1:]
    assert not found
    rows = corpus(spark, SF, "trade").filter("doc_id < 20")
    copies = rows.unionByName(rows.withColumn("doc_id", F.col("doc_id") + 1000))
    tree = parse_path("//order//item", "all")
    once, twice = ({r.shape: r.runs for r in moves_by_shape(TreeIndex(x), {"q": tree}).collect()} for x in (rows, copies))
    assert twice == {k: 2 * n for k, n in once.items()}
    with pytest.raises(ValueError, match="distances"):
        moves_by_shape(TreeIndex(rows), {"q": tree}, policy="max_gap")


def test_moves_exchange_shapes_once(spark):
    """A stored index brings documents together, and only shapes are exchanged, each in the narrowest integers that hold it."""
    tree = parse_path("//customer//order//item", "all")
    costs = plan_costs(moves_by_shape(workloads.index_of(spark, SF, "trade"), {"q": tree}))
    assert costs.exchanges == 1
    for top, width in ((3, 2), (1 << 15, 4), (1 << 31, 8)):
        rows = np.array([[1, 1, top], [2, 2, 3]])
        key = shape_key(rows)
        assert len(key) == 1 + 6 * width
        assert (rows_of_key(key) == rows).all()


def test_move_lists_are_dealt_before_they_are_postings(spark, tmp_path):
    """Nodes are exchanged, not the postings made of them; the stored lists are the corpus's own."""
    tokens = ["elem:customer", "elem:order", "elem:item", "pair:returnflag=R"]
    plan = plan_of(trade_tree(spark, SF, tokens, 8))
    assert plan.index("Generate") < plan.index("Exchange")
    idx = TreeIndex(trade_tree(spark, SF, tokens, 8)).store(str(tmp_path / "index"), 4, placed=True, by_token=False)
    assert plan_costs(idx.postings.groupBy("doc_id").count()).exchanges == 0
    assert sorted(idx.postings.collect()) == sorted(corpus(spark, SF, "trade").filter(F.col("token").isin(tokens)).collect())


def test_values_that_no_list_names_stay_behind(spark):
    """Of the tables only what the named lists show is read and exchanged; places are those in the whole."""
    tokens = ["elem:item", "pair:linestatus=F", "elem:priority"]
    named = trade_tree(spark, SF, tokens)
    assert "l_linestatus" in plan_of(named)
    assert not any(c in plan_of(named) for c in ("l_returnflag", "o_orderpriority", "o_orderstatus", "c_mktsegment"))
    assert sorted(named.collect()) == sorted(corpus(spark, SF, "trade").filter(F.col("token").isin(tokens)).collect())


def test_lists_read_together_take_no_token_order(spark, tmp_path):
    """Lists that moves are counted on are written as they come out of the encoder: no sort by token, which spills."""
    for by_token in (True, False):
        name = f"tokens_{by_token}".lower()
        TreeIndex(trade_tree(spark, SF, ["elem:customer"], 8)).store(str(tmp_path / name), 4, name, placed=True, by_token=by_token)
        told = {r.col_name: r.data_type for r in spark.sql(f"DESCRIBE EXTENDED {name}").collect()}
        assert ("token" in told.get("Sort Columns", "")) == by_token


def test_worse_documents(spark):
    """Documents are counted and not shapes, and a nation's customers count together."""
    names = ("w02_twig_trade", "w03_chain_trade")
    found = {r["query"]: r.worse for r in workloads.worse_documents(spark, SF, names).collect()}
    for name in names:
        source, tree = workloads.pattern(name)
        each = match_moves(TreeIndex(corpus(spark, SF, source)), tree, extract="all", algos=("virtual", "pair_repair"))
        by_doc = each.groupBy("doc_id").pivot("algo", ["virtual", "pair_repair"]).agg(F.sum("physical"))
        assert found[name] == by_doc.filter("virtual > pair_repair").count()
    assert found["w02_twig_trade"] > 0


def test_cost_moves(spark):
    idx, tree = TreeIndex(corpus(spark, SF, "trade")), parse_path("//customer//order//item", "all")
    by = {r.algo: r.n for r in match_moves(idx, tree, algos=("virtual", "edge_repair")).groupBy("algo").agg(F.sum("physical").alias("n")).collect()}
    assert by["virtual"] <= by["edge_repair"]
    seeks = [match_moves(idx, tree, extract=e).agg(F.sum("physical")).first()[0] for e in (("customer", "order", "item"), ("customer", "order"), ("customer",))]
    assert seeks == sorted(seeks, reverse=True)
    assert seeks[2] < seeks[0] / 2
    assert {r.node for r in explain_match(idx, tree).collect()} == {"customer", "order", "item"}


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString()


@pytest.fixture
def spread(spark):
    """Nothing packs small tables into one partition: rows that belong together must be brought together."""
    settings = {"spark.sql.shuffle.partitions": "8", "spark.sql.adaptive.coalescePartitions.enabled": "false", "spark.sql.autoBroadcastJoinThreshold": "-1"}
    before = {k: spark.conf.get(k) for k in settings}
    for k, v in settings.items():
        spark.conf.set(k, v)
    yield spark
    for k, v in before.items():
        spark.conf.set(k, v)


@pytest.mark.parametrize(
    ("name", "path", "extract"),
    [
        ("trade", '//order[priority = "1-URGENT" and item]', "all"), ("trade", '//customer/order[item/returnflag = "R"]/item', ("order", "item")), ("prose", '//doc[@lang = "en" and line]', "all"),
        ("dialog", '//turn[@role = "user" and line["the"]]', "last"), ("session", "//user/day/event", "all"), ("session", '//user/day[event/event_type = "click"]', ("day",)), ("page", "//ul/li/a", "all"),
        ("page", "//div//p/b", ()), ("nation", '//nation/customer[mktsegment = "BUILDING"]/order', "all"), ("chain", "//a[b or c/d]/d", "last"),
    ],
)
def test_strategies_agree_over_many_partitions(spread, name, path, extract):
    tree = parse_path(path, extract)
    for idx in (TreeIndex(corpus(spread, SF, name)), workloads.index_of(spread, SF, name)):
        kernel = tuples(twig_match(idx, tree, strategy="kernel"))
        assert tuples(twig_match(idx, tree)) == kernel
        assert tuples(twig_match(idx, tree, strategy="relational")) == kernel
    assert kernel or name == "page"


def test_random_patterns_equal_brute_force_over_many_partitions(spread, monkeypatch):
    monkeypatch.setattr("treematch.operators.reduce.STRETCH_ROWS", 3)  # documents are cut between islands
    rng = Random(77)
    docs = [random_document(rng, "abc", rng.randint(2, 6)) for _ in range(60)]
    rows = [(t, "elem", d, 0, *x, str(x[0])) for d, lists in enumerate(docs) for t, p in lists.items() for x in zip(p.begin, p.end, p.level, p.parent, strict=True)]
    schema = "token string, kind string, doc_id long, segment long, begin long, end long, level int, parent_begin long, node_key string"
    idx = TreeIndex(spread.createDataFrame(rows, schema))
    for _ in range(14):
        root = random_tree(rng, "abc", rng.randint(1, 5), rng.random() < 0.7, rng.random() < 0.6)
        names = [f.name for f in QueryTree(root).nodes]
        extract = rng.choice([None, (), tuple(rng.sample(names, rng.randint(1, len(names))))])
        tree = QueryTree(root, extract, rng.choice(["exists", "alternatives"]))
        if not tree.returned:
            wanted = sorted((d,) for d, lists in enumerate(docs) if list(match(tree, lists, "brute")[0]))
        else:
            wanted = sorted(((d, *t) for d, lists in enumerate(docs) for t in match(tree, lists, "brute")[0]), key=str)
        for strategy in ("hybrid", "relational"):
            found = twig_match(idx, tree, strategy=strategy).collect()
            assert sorted(((r[0], *(x and x.begin for x in r[1:])) for r in found), key=str) == sorted(wanted, key=str), (strategy, tree)


def test_witnesses_are_settled_before_the_kernel():
    both = core_of(parse_path('//customer[mktsegment = "BUILDING"]//order[priority = "1-URGENT" and .//item[returnflag = "R"]]', ("order",)))
    assert both.settled and [f.name for f in both.tree.nodes] == ["order"]
    pair = core_of(parse_path('//nation//customer//order[item/returnflag = "R"]', ("customer", "order")))
    assert not pair.settled
    assert [f.name for f in pair.tree.nodes] == ["customer", "order", "item"]  # the item's child edge is the kernel's, its leaf is settled
    assert core_of(parse_path("//a//b//c", ("c",))).settled
    assert [f.name for f in core_of(parse_path("//a//b//c", ("a", "c"))).tree.nodes] == ["a", "b", "c"]
    assert core_of(parse_path('//a[b or .//c]', ())).settled


@pytest.mark.parametrize("name", ["w02_twig_trade", "w09_and_or_dialog", "w12_child_session", "w05_mid2_pages", "w04_levels3"])
def test_matching_a_stored_index_has_no_exchange(spread, name):
    source, tree = workloads.pattern(name)
    idx = workloads.index_of(spread, SF, source)
    found = twig_match(idx, tree)
    assert "Exchange" not in plan_of(found)
    assert "PushedFilters: [In(token" in found._jdf.queryExecution().executedPlan().verboseStringWithOperatorId() + found._jdf.queryExecution().toString()
    spread.conf.set("spark.sql.shuffle.partitions", "5")  # whatever the number of buckets
    assert "Exchange" not in plan_of(twig_match(idx, tree))


def test_reduction_has_one_exchange(spark):
    for path in ("//article//p//b", "//ul/li[a]//b", "//body[.//ul/li and p/b]"):
        idx, tree = TreeIndex(corpus(spark, SF, "page")), parse_path(path, "all")
        plan = plan_of(reduced(idx.lists(tree.tokens), tree))
        assert plan.count("Exchange") == 1
        assert "Cartesian" not in plan


def test_matching_has_one_exchange_after_the_scan(spark):
    for path in ("//article//p//b", "//ul/li[a]//b"):
        idx, tree = TreeIndex(corpus(spark, SF, "page")), parse_path(path, "all")
        assert plan_of(twig_match(idx, tree)).count("Exchange") == 1
        assert plan_of(twig_match(idx, tree, strategy="kernel", count_only=True)).count("Exchange") == 1


def test_twigs_by_leaves(spark):
    idx = workloads.index_of(spark, SF, "page")
    for path, extract in (("//body[.//ul/li/a and .//p//b]", ("body", "a", "b")), ("//p//p//b", "all"), ("//div//ul/li", "last")):
        tree = parse_path(path, extract)
        assert tuples(twig_match(idx, tree, encoding="dewey")) == tuples(twig_match(idx, tree))
    with pytest.raises(UnsupportedPattern):
        twig_match(idx, parse_path('//p["the"]'), encoding="dewey")


def test_spine_survives_the_disk(spark, tmp_path):
    rows = corpus(spark, SF, "nation")
    tree = parse_path("//nation//customer//order", "all")
    assert twig_match(TreeIndex(rows).write(str(tmp_path / "n"), shards=2), tree).count() == twig_match(TreeIndex(rows), tree).count() == 1500


def test_index_on_disk(spark, tmp_path):
    rows = corpus(spark, SF, "dialog")
    idx = TreeIndex(rows).write(str(tmp_path / "index"), shards=3)
    assert "PushedFilters: [In(token" in idx.lists(["word:the", "elem:line"])._jdf.queryExecution().toString() or "token" in plan_of(idx.lists(["word:the"]))
    tree = parse_path('//turn//line["the"]', "all")
    assert tuples(twig_match(idx, tree)) == tuples(twig_match(TreeIndex(rows), tree))
    again = idx.compact(shards=2)
    assert again.postings.count() == rows.count()
    stats = {r.token: r for r in again.token_stats().collect()}
    assert stats["elem:conv"].n_docs == stats["elem:conv"].n_postings
    outer = TreeIndex(corpus(spark, SF, "page").filter("doc_id < 3 and token = 'elem:p'")).with_outer()
    inner = outer.filter("outer_begin >= 0")
    assert outer.filter("outer_begin >= begin").count() == 0
    assert inner.count() > 0


def test_index_in_pieces(spark, tmp_path):
    """Postings are dealt once, as nodes; an index is written, appended to, compacted and matched without an exchange of them."""
    import pyarrow.parquet as pq

    def files(idx):
        return [f.to_table(columns=["token", "doc_id", "begin"]) for f in pq.ParquetDataset(idx.path.removeprefix("file:")).fragments]

    shuffles = spark.sparkContext._jsc.sc().newShuffleId
    rows, tree = corpus(spark, SF, "trade"), parse_path("//customer//order//item", "all")
    even, odd = trade_parts(spark, SF, ("doc % 2 = 0", "doc % 2 <> 0"), str(tmp_path / "items"), tasks=6)
    assert "l_linenumber" in plan_of(rows)
    assert not any("l_linenumber" in plan_of(x) for x in (even, odd))  # items are numbered once for both
    half = TreeIndex(even).write(str(tmp_path / "index"), shards=2, pieces=3, placed=True)
    assert sorted(half.postings.collect()) == sorted(rows.filter("doc_id % 2 = 0").collect())
    whole = half.append(odd, shards=2, placed=True)
    assert len(files(whole)) == 12
    before = shuffles()
    idx = whole.compact(shards=2)
    assert shuffles() == before + 1
    assert sorted(idx.postings.collect()) == sorted(rows.collect()) == sorted(whole.postings.collect())
    assert sorted(TreeIndex.read(spark, idx.path).postings.collect()) == sorted(rows.collect())
    found = twig_match(idx, tree)
    assert plan_costs(found).exchanges == 0
    assert tuples(found) == tuples(twig_match(TreeIndex(rows), tree))
    held = files(idx)
    assert len(held) == 6
    assert all(f.equals(f.sort_by([("token", "ascending"), ("doc_id", "ascending"), ("begin", "ascending")])) for f in (*held, *files(whole)))
    assert sum(len(set(f["doc_id"].to_pylist())) for f in held) == rows.select("doc_id").distinct().count()
    assert spark.conf.get("spark.sql.sources.bucketing.autoBucketedScan.enabled") == "true"
    assert plan_costs(operator_queries.o08_index_roundtrip(spark, SF)).exchanges == 0


def test_pieces_of_rows_that_lie_anywhere(spark, tmp_path):
    """Rows that nobody dealt, segments, links, and another number of shards."""
    rows, tree = corpus(spark, SF, "nation"), parse_path("//nation//customer//order", "all")
    idx = TreeIndex(rows.filter("doc_id < 9")).write(str(tmp_path / "n"), shards=2, links=True, pieces=2).append(rows.filter("doc_id >= 9"))
    for each in (idx, idx.compact(shards=2), idx.compact(shards=3)):
        assert each.linked and not each.bucketed
        assert sorted(each.postings.select(*rows.columns).collect()) == sorted(rows.collect())
        assert twig_match(each, tree).count() == 1500


def test_every_query_has_a_place():
    known = workloads.QUERIES | operator_queries.QUERIES
    assert set(oracles.ORACLES) <= set(known)
    rows_only = set(known) - set(oracles.ORACLES) - set(operator_queries.ORACLES)
    assert rows_only == {"c01_moves_by_algo", "c04_saving", "c05_moves_by_extraction", "c06_policies", "c11_plan_costs"}


def test_stream_equals_batch(spark, tmp_path):
    from treematch.streaming import closed_days, encode_days, match_closed_days
    from treematch.streaming.sessions import event_stream

    tree = parse_path('//day//event[event_type = "purchase"]', ("event",))
    out = str(tmp_path / "matches")
    run = match_closed_days(closed_days(event_stream(spark, SF)), tree, lambda df, n: df.write.mode("append").parquet(out), str(tmp_path / "progress"))
    run.awaitTermination()
    events = spark.read.parquet(f"{SF}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    latest = events.agg(F.max("ts")).first()[0]
    days = closed_days(events).filter(F.col("day").cast("timestamp") + F.expr("interval 1 day") <= F.lit(latest) - F.expr("interval 1 hour"))
    batch = twig_match(TreeIndex(encode_days(days)), tree)
    assert tuples(spark.read.parquet(out)) == tuples(batch)


def test_cost_tables_compare_every_level_and_keyword_workload():
    from treematch.plans import workloads

    assert {n for n in workloads.PATTERNS if n.startswith(("w04", "w05", "w06"))} <= set(workloads.MOVE_QUERIES)


def test_plan_costs_are_those_of_the_run(spark, tmp_path):
    from treematch.operators import plan_costs, task_skew

    postings = corpus(spark, SF, "prose")
    idx, tree = TreeIndex(postings).store(str(tmp_path / "index"), 4), parse_path('//doc[line and "the"]', ("doc",))
    bucketed = plan_costs(twig_match(idx, tree))
    assert bucketed.exchanges == 0 and bucketed.shuffled_bytes == 0
    assert bucketed.rows == twig_match(idx, tree).count() > 0
    assert bucketed.kept_rows == idx.lists(tree.tokens).count() <= bucketed.scanned_rows <= idx.postings.count()
    shuffled = plan_costs(idx.postings.groupBy("token").count())
    assert shuffled.exchanges == 1 and shuffled.shuffled_bytes > 0 and shuffled.kept_rows == shuffled.scanned_rows == idx.postings.count()
    assert plan_costs(idx.postings.filter("token = 'no such token'")).rows == 0
    skew = task_skew(idx.postings).first()
    assert skew["tasks"] <= 4 and skew["median"] <= skew["fullest"] <= idx.postings.count()
