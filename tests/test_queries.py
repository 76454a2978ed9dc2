"""Every registered query of the engine against its DuckDB SQL on the smallest tables."""

import pytest

import __spark_entry__ as entry

SMALL = "/root/testdata/sf0.001"


QUERIES, SQL = entry._own()


def rows(frame):
    cols = sorted(frame.columns)

    def plain(v):
        if isinstance(v, (list, tuple)) or hasattr(v, "tolist") and getattr(v, "ndim", 0):
            return str([float(x) for x in v])
        if v is None or str(v) in ("<NA>", "NaT", "nan"):
            return None
        return float(v) if isinstance(v, (int, float)) or hasattr(v, "dtype") else v

    return cols, sorted(([plain(v) for v in r] for r in frame[cols].itertuples(index=False)), key=repr)


@pytest.mark.parametrize("name", sorted(QUERIES))
def test_query(spark, duck, name):
    got = QUERIES[name](spark, SMALL).toPandas()
    if name in SQL:
        want = duck.sql(SQL[name]).df()
        assert rows(got) == rows(want)
    else:
        assert len(got)


def test_sort_agg_collect_returns_whole_rows(spark):
    want = {r["vec_id"]: [float(x) for x in r["embedding"]] for r in spark.read.parquet(f"{SMALL}/embeddings.parquet").collect()}
    got = QUERIES["sort_agg_collect"](spark, SMALL).collect()
    assert {r["i"]: [float(x) for x in r["line"]] for r in got} == want and {len(x) for x in want.values()} == {64}


def _scans(query) -> int:
    return query._jdf.queryExecution().executedPlan().toString().count("FileScan parquet")


def test_trial_runs_are_of_the_cells_of_the_table(spark):
    got = QUERIES["probe_overhead"](spark, SMALL)
    cells = spark.read.parquet(f"{SMALL}/embeddings.parquet").count() * 64
    assert _scans(got) == 2 and {r["points"] for r in got.collect()} == {cells}


def test_chunk_grids_are_of_the_series_of_the_table(spark):
    got = QUERIES["udtf_chunk_grid"](spark, SMALL)
    events = spark.read.parquet(f"{SMALL}/events.parquet").count()
    assert _scans(got) == 1 and sum(r["hi"] - r["lo"] for r in got.collect()) == events


def test_offsets_are_of_the_cells_of_the_table(spark):
    got = QUERIES["udtf_offsets"](spark, SMALL)
    quantity = spark.read.parquet(f"{SMALL}/lineitem.parquet").agg({"l_quantity": "sum"}).first()[0]
    assert _scans(got) == 2 and next(r["quantity"] for r in got.collect() if r["n"] == 0) == quantity


def test_entry(spark):
    assert entry.entry(spark).count() == 32000
