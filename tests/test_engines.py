"""Distributed engines on a random tree, against brute force and each other."""

import random

import pytest
from pyspark.sql import functions as F

from keytree.functions.ids import ByteIds, LongIds, ids_for, level_table
from keytree.functions.tokens import normalise
from keytree.operators import all_lca, engines, index, kernels, match
from keytree.operators.prune import drop_ancestors
from keytree.plans import costs, workloads
from keytree.plans.engine import KeywordEngine
from keytree.sources import trees
from keytree.streaming import windows


def dotted(path):
    return ".".join(map(str, path))


@pytest.fixture(scope="module")
def case(spark):
    rng = random.Random(3)
    paths = [(0,)]
    for _ in range(90):
        p = (*rng.choice(paths[-40:]), rng.randint(0, 4))
        if p not in paths and len(p) < 7:
            paths.append(p)
    words = {f"w{i}": sorted(rng.sample(paths, rng.randint(1, 12))) for i in range(9)}
    asked = {q: rng.sample(sorted(words), rng.choice((1, 2, 2, 3, 4))) for q in range(8)}
    nodes = trees.from_lists(spark, {w: [dotted(p) for p in v] for w, v in words.items()}).cache()
    lists = {q: [words[w] for w in ws] for q, ws in asked.items()}
    return nodes, workloads.given(spark, asked).cache(), {(q, dotted(v)) for q, s in lists.items() for v in kernels.roots_brute(s)}, {(q, dotted(v)) for q, s in lists.items() for v in kernels.all_lcas_brute(s)}


@pytest.fixture(scope="module")
def packed(case):
    return index.build(case[0], block_size=3)


def answers(found, ids):
    return {(r[0], r[1]) for r in found.select("query_id", ids.dewey(F.col("key"))).collect()}


@pytest.mark.parametrize("options", [
    {"algorithm": "declarative"}, {"algorithm": "mask"}, {"algorithm": "stack"}, {"algorithm": "chain"}, {"algorithm": "auto"}, {"algorithm": "probe", "buffer": 3}, {"algorithm": "cursor", "buffer": 1},
    {"algorithm": "fold"}, {"algorithm": "pairwise"}, {"algorithm": "declarative_nested"}, {"algorithm": "props", "strategy": "theta"}, {"algorithm": "props", "strategy": "presence", "order": "given"}, {"algorithm": "probe", "lists": "core"},
], ids=str)
def test_engines(case, packed, options):
    assert answers(engines.roots(packed, case[1], **options), packed.ids) == case[2]


@pytest.mark.parametrize("kind", ["binary", "array"])
def test_other_encodings(case, kind):
    ix = index.build(case[0], kind, block_size=4)
    assert ix.ids.kind == kind
    for algorithm in ("props", "stack", "cursor", "probe"):
        assert answers(engines.roots(ix, case[1], algorithm), ix.ids) == case[2]
    assert answers(all_lca.all_lcas(ix, case[1], "mask"), ix.ids) == case[3]


@pytest.mark.parametrize("method", ["walk", "mask"])
def test_all_lcas(case, packed, method):
    assert answers(all_lca.all_lcas(packed, case[1], method), packed.ids) == case[3]


@pytest.mark.parametrize("strategy", ["lead", "range"])
def test_prune(case, packed, strategy):
    batch = engines.Batch(packed, case[1])
    assert answers(drop_ancestors(engines.candidates(batch, "presence"), ["query_id"], packed.ids, strategy, level=2), packed.ids) == case[2]


def test_stored_index(case, packed, spark, tmp_path):
    packed.write(str(tmp_path / "ix"))
    back = index.TreeIndex.read(spark, str(tmp_path / "ix"))
    assert back.postings.count() == packed.postings.count() and back.blocks.count() == packed.directory.count()
    assert answers(engines.roots(back, case[1], "probe"), back.ids) == case[2]
    plan = back.postings.where("word = 'w1'")._jdf.queryExecution().toString()
    assert "PushedFilters: [IsNotNull(word), EqualTo(word,w1)]" in plan


def test_no_nested_loops_or_cartesian_products(case, packed):
    for options in ({"algorithm": "props"}, {"algorithm": "mask"}, {"algorithm": "probe"}):
        plan = engines.roots(packed, case[1], **options)._jdf.queryExecution().executedPlan().toString()
        assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan


def test_engine_front(spark):
    engine = KeywordEngine(index.build(trees.school(spark)))
    assert {r["dewey"] for r in engine.search(["John", "BEN", "class"], "mask").collect()} == {"0.1.1", "0.1.2"}
    assert [d for d, _ in engine.iter_answers(["john", "ben"], 2)] == ["0.1.1", "0.1.2", "0.2.0.0"]
    assert {d for d, _ in engine.iter_lcas(["john", "ben"], 2)} == {"0", "0.1", "0.1.1", "0.1.2", "0.2.0.0"}
    assert [d for d, _ in engine.iter_lcas(["class"])] == ["0.1.0", "0.1.1", "0.1.2", "0.1.3", "0.1.4"]
    told = engine.explain(["john", "class"])
    assert told["lead"] in ("john", "class") and told["engine"] == "cursor"
    assert engine.sql("select n from freq where word = 'ben'").first()["n"] == 5
    assert engine.search(["john", "nobody"], "mask").count() == 0


def test_errors(case, packed, spark):
    with pytest.raises(ValueError):
        normalise(["  "])
    with pytest.raises(Exception, match="at least one keyword"):
        engines.roots(packed, workloads.given(spark, {1: []}), "mask").count()
    with pytest.raises(ValueError):
        engines.roots(packed, case[1], "nonsense")
    with pytest.raises(ValueError):
        all_lca.all_lcas(packed, case[1], lists="core")
    with pytest.raises(ValueError):
        index.build(case[0], block_size=0)
    with pytest.raises(ValueError):
        trees.build(spark, "", "nonsense")


def test_levels_and_wide_ids(spark):
    widths = [r["paper_width"] for r in level_table(trees.school(spark)).orderBy("level").collect()]
    assert widths == [1, 2, 3, 2, 1]
    deep = trees.from_lists(spark, {"a": [".".join(["0"] + ["1000"] * 9)], "b": ["0.1000.7"]})
    assert isinstance(ids_for(deep), ByteIds) and isinstance(ids_for(trees.school(spark)), LongIds)
    ix = index.build(deep)
    found = engines.roots(ix, workloads.given(spark, {1: ["a", "b"]}), "mask")
    assert answers(found, ix.ids) == {(1, "0.1000")}


def test_counted_lists(case, packed):
    batch = engines.Batch(packed, case[1])
    q = next(q for q, _ in sorted(case[2]))
    lists = costs.lists_of(batch, q)
    assert {(q, dotted(v)) for v in kernels.eager_roots(lists)} == {a for a in case[2] if a[0] == q}


def test_markup_rules():
    rows = trees.page_nodes('<div id="x"><p>a<b>b<p>c<br>d</div>tail<script>if("</p>")</script>')
    assert [(t, s) for _, t, s in rows] == [("div", None), ("@id", "x"), ("p", None), ("#text", "a"), ("b", None), ("#text", "b"), ("p", None), ("#text", "c"), ("br", None), ("#text", "d"), ("#text", "tail"), ("script", None)]
    assert [len(p) for p, t, _ in rows if t == "p"] == [2, 4]  # the open b swallows the paragraph
    shallow = trees.page_nodes("<div><p>a<b>b<p>c</div>", close_inline=True)
    assert [len(p) for p, t, _ in shallow if t == "p"] == [2, 2]


def test_stream_equals_batch(spark, tmp_path):
    rows = [(i, f"2024-01-0{1 + i // 40} {i % 24:02d}:{i % 60:02d}:00", i % 5, ("error", "purchase", "view")[i % 3], float(i), '{"k": 1}') for i in range(200)]
    events = spark.createDataFrame(rows, "event_id long, ts string, user_id long, event_type string, value double, props string").withColumn("ts", F.to_timestamp("ts"))
    events.coalesce(1).write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(events.schema).parquet(str(tmp_path / "in"))
    query = windows.roots_by_window(stream, ["error", "purchase"], "tumbling", "6 hours").writeStream.format("memory").queryName("roots").outputMode("append").option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    query.awaitTermination()
    got = {tuple(r) for r in spark.table("roots").collect()}
    batch = {tuple(r) for r in windows.roots_by_window(events, ["error", "purchase"], "tumbling", "6 hours").collect()}
    last = max(r[1] for r in batch)
    assert got and got <= batch and {r for r in batch if r[1] < last.replace(hour=0)} <= got
    once = windows.stream_postings(stream).writeStream.format("memory").queryName("posts").option("checkpointLocation", str(tmp_path / "cp2")).trigger(availableNow=True).start()
    once.awaitTermination()
    assert spark.table("posts").where("word = 'error'").count() == 67


def test_table_functions(spark):
    from keytree.plans.sql import register

    register(spark)
    got = spark.sql("SELECT dewey FROM smallest_roots(array(array('0.0', '0.2'), array('0.0', '0.1')))").collect()
    assert [r["dewey"] for r in got] == ["0.0"]
    assert {r["dewey"] for r in spark.sql("SELECT dewey FROM all_lcas(array(array('0', '0.1'), array('0.1')))").collect()} == {"0", "0.1"}
    pages = spark.createDataFrame([(1, "<p>a<p>b"), (2, None)], "id long, html string")
    pages.createOrReplaceTempView("some_pages")
    assert spark.sql("SELECT id, tag FROM some_pages, LATERAL html_nodes(html)").where("tag = 'p'").count() == 2


def test_files(spark, tmp_path):
    from keytree.plans import experiments
    from keytree.sources import files

    (tmp_path / "n.csv").write_text("id,tag,text\n0,root,\n0.0,a,red fox\n0.1,b,red dog\n")
    (tmp_path / "m.xml").write_text("<list><item>red</item><item>fox</item></list>")
    ix = index.build(files.nodes_from_csv(spark, str(tmp_path / "n.csv")))
    assert {r["dewey"] for r in KeywordEngine(ix).search(["red", "fox"], "mask").collect()} == {"0.0"}
    marked = KeywordEngine(index.build(files.nodes_from_markup(spark, str(tmp_path / "m.xml"))))
    assert [r["depth"] for r in marked.search(["red", "fox"], "mask").collect()] == [3]
    files.write_answers(marked.search(["red"], "mask"), str(tmp_path / "out"), "json")
    assert spark.read.json(str(tmp_path / "out")).count() == 1
    rows = experiments.counted_cells(ix, [(1, 2)], 1)
    assert {r["engine"] for r in rows} == {"probe", "cursor", "stack"} and len({r["answers"] for r in rows}) == 1
    assert [r["buffer"] for r in experiments.buffer_sweep(ix, (1, 2), (1, None))] == [1, None]


def test_workload_grids_follow_the_table(spark):
    from keytree.contract import ORACLE_SQL, QUERIES

    words = lambda *lengths: spark.createDataFrame([(f"w{i}", n) for i, n in enumerate(lengths)], "word string, n long")
    assert workloads.scale_of(words(86_551, *[11_000] * 16, *[1_000] * 154)) == 10
    assert workloads.scale_of(words(1_872, *[1_000] * 2, *[100] * 28, *[10] * 472)) == 1_000
    assert workloads.scale_of(words(*[100_000] * 12)) == 1 and workloads.scale_of(words(2)) == 100_000
    cells = workloads.grids(1)
    assert {c for c in cells["w8"]} == {(a, b) for a in (10, 100, 1_000, 10_000) for b in (10, 100, 1_000, 10_000, 100_000) if b >= a}
    assert set(cells["w9"]) == {(f, *[100_000] * (k - 1)) for f in (10, 100, 1_000, 10_000) for k in (2, 3, 4, 5)}
    assert set(cells["w10"]) == {(f,) * k for f in workloads.LADDER for k in (2, 3, 4, 5)}
    assert {f"workload_{n}" for n in cells} <= set(QUERIES) and {f"workload_{n}" for n in cells} <= set(ORACLE_SQL)


@pytest.mark.parametrize("k", [62, 63, 70, 130])
def test_more_keywords_than_a_mask_word_holds(spark, k):
    words = {f"w{i}": [f"0.0.{i}", f"0.1.{i}"] if i else ["0.0.0", "0.1.0", "0.2.0"] for i in range(k)}
    ix = index.build(trees.from_lists(spark, words))
    asked = workloads.given(spark, {1: sorted(words), 2: ["w0", "w1"]})
    want = {(1, "0.0"), (1, "0.1"), (2, "0.0"), (2, "0.1")}
    assert answers(engines.roots(ix, asked, "mask"), ix.ids) == answers(engines.roots(ix, asked, "stack"), ix.ids) == want
    assert answers(all_lca.all_lcas(ix, asked, "mask"), ix.ids) == want | {(1, "0"), (2, "0")}


def test_neighbours_across_coarse_ranges_and_beyond_the_broadcast(case, packed, monkeypatch):
    monkeypatch.setattr("keytree.functions.ids.COARSE_BITS", 1)
    monkeypatch.setattr(match, "BROADCAST_BLOCKS", 0)
    batch = engines.Batch(packed, case[1])
    show = lambda found: {(r["query_id"], r["i"], r["key"], r["left"] and r["left"]["key"], r["right"] and r["right"]["key"]) for r in found.collect()}
    want = show(match.match_theta(batch.probes(), batch.others, packed.ids))
    for level in (2, 3):
        assert show(match.match_window(batch.probes(), batch.others, packed.ids, level)) == want
        assert show(match.match_cursor(batch.probes(), batch.others, packed.ids, level)) == want
    words = batch.words.where("i > 0").select("query_id", "i", "word")
    assert show(match.match_directory(batch.probes(), words, packed.directory, packed.blocks, packed.ids)) == want


def test_engines_agree_on_web_pages(spark, tmp_path):
    pages = [(i, "u", f"<div><p class='x{i % 3}'>red fox {i}</p><ul><li>blue</li><li>red</li></ul></div><footer>fox</footer>") for i in range(12)]
    spark.createDataFrame(pages, "page_id long, url string, html string").write.parquet(str(tmp_path / "pages.parquet"))
    ix = index.build(trees.build(spark, str(tmp_path), "site"))
    asked = workloads.given(spark, {1: ["red", "fox"], 2: ["blue", "footer"], 3: ["li", "x1"]})
    found = [answers(engines.roots(ix, asked, a), ix.ids) for a in ("mask", "cursor", "declarative_nested")]
    assert found[0] == found[1] == found[2] and len(found[0]) > 20


def test_exists_over_pairs_reads_the_lists_only(case, packed):
    stored = index.TreeIndex(packed.ids, packed.postings, None, packed.block_size)  # as read from files: no nodes
    found = engines.roots(stored, case[1], "declarative_nested")
    plan = found._jdf.queryExecution().toString()
    assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan
    assert answers(found, packed.ids) == case[2]


def test_answers_as_html_are_whole_or_an_error(spark):
    from keytree.operators import answers as shown

    ix = index.build(trees.school(spark))
    found = engines.roots(ix, workloads.given(spark, {1: ["john", "ben"]}), "mask")
    assert len(shown.to_html(found, ix.nodes, ix.ids)) == 3
    with pytest.raises(ValueError, match="more than 2 nodes"):
        shown.to_html(found, ix.nodes, ix.ids, 2)


def test_late_events_first_roots_and_batches(spark, tmp_path):
    schema = "event_id long, ts string, user_id long, event_type string, value double, props string"
    early = [(1, "2024-01-01 00:10:00", 7, "error", 1.0, "{}"), (2, "2024-01-01 00:20:00", 7, "purchase", 1.0, "{}"), (3, "2024-01-01 05:00:00", 7, "view", 1.0, "{}")]
    late = [(4, "2024-01-01 00:30:00", 8, "error", 1.0, "{}"), (5, "2024-01-01 05:10:00", 8, "error", 1.0, "{}"), (6, "2024-01-01 05:20:00", 8, "purchase", 1.0, "{}"), (7, "2024-01-01 09:00:00", 9, "view", 1.0, "{}")]
    between = [(8, "2024-01-01 05:30:00", 9, "view", 1.0, "{}")]  # a batch's late rows are judged by the watermark of the one before
    for k, rows in enumerate((early, between, late)):
        spark.createDataFrame(rows, schema).withColumn("ts", F.to_timestamp("ts")).coalesce(1).write.parquet(str(tmp_path / "in" / str(k)))

    def stream():
        return spark.readStream.schema(spark.read.parquet(str(tmp_path / "in" / "0")).schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").option("latestFirst", "false").parquet(str(tmp_path / "in"))

    query = windows.first_roots(stream(), ["error", "purchase"]).writeStream.format("memory").queryName("firsts").outputMode("append").option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    query.awaitTermination()
    assert {(r["user_id"], r["event_id"]) for r in spark.table("firsts").collect()} == {(7, 2), (8, 6)}
    windows.append_postings(windows.stream_postings(stream()), str(tmp_path / "out"), str(tmp_path / "cp2")).awaitTermination()
    kept = spark.read.parquet(str(tmp_path / "out")).where("word = 'error'").select("ts").collect()
    assert len(kept) == 2  # the event at 00:30 came more than an hour behind
