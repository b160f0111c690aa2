"""What must hold of the code and of the plans, not of the results."""

import ast
import pathlib

from pyspark.sql import functions as F

from cocluster.operators.density import row_density
from cocluster.operators.matrix import build_matrix, sparse_rows
from cocluster.sources.io import load
from cocluster.sources.model import fit, score

from .conftest import SF

TOP = pathlib.Path(__file__).resolve().parent.parent


def plan(df) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def imports(path: pathlib.Path) -> set[str]:
    found = set()
    for node in ast.walk(ast.parse(path.read_text())):
        if isinstance(node, ast.Import):
            found |= {a.name for a in node.names}
        elif isinstance(node, ast.ImportFrom):
            found.add("." * node.level + (node.module or ""))
    return found


def test_nothing_else_imports_the_subpackage():
    for path in (TOP / "cocluster").rglob("*.py"):
        if "llm" not in path.relative_to(TOP).parts:
            assert not any("llm" in name for name in imports(path)), path


def test_no_local_checkpoint_and_no_rdd():
    for path in (TOP / "cocluster").rglob("*.py"):
        code = path.read_text()
        assert "localCheckpoint" not in code and ".rdd" not in code, path


def test_scan_reads_what_it_needs(spark):
    rows = sparse_rows(load(spark, SF, "documents"), build_matrix(load(spark, SF, "documents").limit(20)).features)
    text = plan(rows)
    assert "ReadSchema: struct<doc_id:bigint,text:string>" in text and "Exchange" not in text


def test_filters_reach_the_scan(spark):
    docs = load(spark, SF, "documents").where("lang = 'fr'").select("doc_id")
    assert "PushedFilters: [IsNotNull(lang), EqualTo(lang,fr)]" in plan(docs)


def test_populate_is_map_only(spark):
    docs = load(spark, SF, "documents")
    assert "Exchange" not in plan(score(docs, fit(docs.limit(60))))


def test_density_needs_no_cartesian_product(spark):
    mat = build_matrix(load(spark, SF, "documents").limit(30))
    text = plan(row_density(mat, mat.features.where(F.col("word_id") < 5).select("word_id")))
    assert "CartesianProduct" not in text


def test_broadcast_is_bounded(spark):
    from cocluster.operators.ops import broadcast_join

    a, b = spark.range(100).toDF("i"), spark.range(50).toDF("j")
    few, many = (broadcast_join(a, b, a["i"] == b["j"], most) for most in (50, 49))
    assert "BroadcastHashJoin" in plan(few) and "SortMergeJoin" in plan(many)
    assert few.count() == many.count() == 50


def test_stream_sessions_go_through_files(spark, tmp_path):
    from cocluster.plans.ops_queries import QUERIES
    from cocluster.streaming.streams import run_to_last, window_counts

    assert "FileScan parquet" in plan(QUERIES["stream_sessions"](spark, SF))
    rows = load(spark, SF, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    for k in range(3):
        rows.where(F.col("event_id") % 3 == k).coalesce(1).write.parquet(str(tmp_path / f"{k}"))
    parts = spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(str(tmp_path))
    days = run_to_last(window_counts(parts, "event_type", "1 day"))
    assert days.agg(F.sum("n")).head()[0] == rows.count()
    assert days.count() == days.select("window", "event_type").distinct().count()
    (tmp_path / "none").mkdir()
    none = spark.readStream.schema(rows.schema).parquet(str(tmp_path / "none"))
    assert run_to_last(window_counts(none, "event_type", "1 day")).count() == 0


def test_examples_read_given_tables(spark):
    from cocluster.plans import core_queries, ops_queries

    for name in ("entropy_example", "paper_extracted_classes", "paper_tables"):
        assert "FileScan parquet" in plan(core_queries.QUERIES[name](spark, SF)), name
    assert "FileScan parquet" in plan(ops_queries.QUERIES["rows_in_memory"](spark, SF))


def test_entropy_and_purity_rank_differently(spark):
    from cocluster.operators.evaluate import cluster_entropy, dominant_class

    conf = spark.createDataFrame([(1, "a", 50), (1, "b", 50), (2, "a", 80), (2, "b", 10), (2, "c", 5), (2, "d", 5)], "cluster int, class string, n long")
    entropy = {r["cluster"]: round(r["entropy"], 3) for r in cluster_entropy(conf).collect()}
    share = {r["cluster"]: r["share"] for r in dominant_class(conf).collect()}
    assert entropy == {1: 0.693, 2: 0.708} and share == {1: 0.5, 2: 0.8}
