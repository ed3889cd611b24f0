"""Queries whose expressions come from the log of requests, against their SQL."""

import duckdb
import pytest
from pyspark.sql import functions as F

from gapfill.plans import algebra
from gapfill.plans.queries import ORACLES, QUERIES, complete_dfs
from gapfill.sources import catalogs
from gapfill.streaming import requests

SF = "/root/testdata/sf0.001"
#: Requests for Q1 (twice), Q4, Q8 (twice) and Q10; the other rows ask for nothing.
PROPS = ['{"k": 0}', '{"k": 20}', '{"k":3}', '{"a": 1, "k": 7}', '{"k": 12345678901234567890127}', '{"k": 9 }', None, "", "{}", '{"k": null}', '{"k": -4}', '{"k": 5.0}', '{"k": 1e1}', '{"K": 4}', '{"k": 4', "k"]
FEW = {"Q1": 2, "Q4": 1, "Q8": 2, "Q10": 1}
EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


@pytest.fixture(scope="module")
def logs(spark, tmp_path_factory):
    """Folders with the given log, one of odd rows, and an empty one."""
    odd, none = (str(tmp_path_factory.mktemp(x)) for x in ("odd", "none"))
    rows = [(i, None, i % 3, "click", 1.0, p) for i, p in enumerate(PROPS)]
    spark.createDataFrame(rows, EVENTS).write.parquet(f"{odd}/events.parquet")
    spark.createDataFrame([], EVENTS).write.parquet(f"{none}/events.parquet")
    return {"given": SF, "odd": odd, "none": none}


def by_sql(name: str, folder: str):
    with duckdb.connect() as db:
        found = f"{folder}/events.parquet" + ("" if folder == SF else "/*.parquet")
        db.execute(f"CREATE VIEW events AS SELECT * FROM '{found}'")
        out = db.execute(ORACLES[name])
        return [x[0] for x in out.description], sorted(out.fetchall())


def check(spark, logs, name):
    """Spark and SQL give the same rows on each log; returns those of Spark."""
    out = {}
    for at, folder in logs.items():
        df = QUERIES[name](spark, folder)
        out[at] = df.collect()
        assert (df.columns, sorted(tuple(r) for r in out[at])) == by_sql(name, folder), at
    assert not out["none"] and out["odd"] and sorted(out["given"]) != sorted(out["odd"])
    return out


def counts(rows):
    return {r.query_id: r.n_requests for r in rows}


def requested(spark, folder):
    return requests.asked(spark.read.parquet(f"{folder}/events.parquet"), catalogs.SAMPLE_EXPRESSIONS, catalogs.ASKED_DIGIT)


def test_which_events_ask(spark, logs):
    assert counts(requested(spark, logs["odd"]).collect()) == FEW
    given = requested(spark, SF)
    assert given.count() == 10 and given.agg(F.sum("n_requests")).first()[0] == spark.read.parquet(f"{SF}/events.parquet").count()


def test_brute_counters(spark, logs):
    out = check(spark, logs, "brute_counters")
    assert counts(out["odd"]) == FEW
    assert {r.query_id: r.n_paths for r in out["odd"]} == {"Q1": 8, "Q4": 7, "Q8": 2, "Q10": 2}


def test_caution_pairs(spark, logs):
    out = check(spark, logs, "caution_pairs")
    assert {(r.kind, r.better) for r in out["odd"]} <= {(r.kind, r.better) for r in algebra.caution_pairs(spark).collect()}
    assert max(r.n_requests for r in out["odd"]) <= sum(FEW.values())


def test_caution_pairs_primary(spark, logs):
    out = check(spark, logs, "caution_pairs_primary")
    assert {(r.kind, r.better) for r in out["given"]} <= {(r.kind, r.better) for r in algebra.caution_pairs(spark, suffix_kinds="primary").collect()}


def test_what_follows_a_prefix(spark):
    paths = spark.createDataFrame([("a", [3, 1, 4]), ("b", [5])], "query_id string, kinds array<int>")
    kinds = lambda *x: {(r.query_id, r.c) for r in algebra.continuations(paths, *x).collect()}
    assert kinds() == {("a", 4)} and kinds("primary") == {("a", 1), ("a", 4)}


def test_alg1(spark, logs):
    """SQL has no such search: the answers of each sample expression by itself, once the log asks for it."""
    alone = complete_dfs(spark, SF, "alg1").collect()
    for at, n in (("odd", FEW), ("given", counts(requested(spark, SF).collect())), ("none", {})):
        got = {(r.query_id, r.path, r.kind, r.length, r.n_requests) for r in QUERIES["complete_alg1"](spark, logs[at]).collect()}
        assert got == {(*r, n[r.query_id]) for r in alone if r.query_id in n}


@pytest.mark.parametrize("name", ["complete_dfs", "complete_dfs_e5", "complete_e1", "complete_e2", "complete_e3", "complete_e4", "complete_e5", "complete_each_con_preset"])
def test_completions(spark, logs, name):
    assert counts(check(spark, logs, name)["odd"]) == FEW
