import duckdb
import pytest

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SAMPLE = ["w02_match_simple", "w05_order_by_distance", "w06_paths", "w09_cnf", "w14_in_subquery", "w21_expand_any_between", "w27_index_delete", "w29_closure_delete", "w33_subproperty_inverse", "w37_same_as_match", "w48_owl_roundtrip", "w50_stream_match", "w05b_distance_by_index", "w28b_onehop_insert", "w28c_partial_insert", "w29b_symmetric_delete", "w29c_closure_update", "w38_exp_expand_sweep", "w59_sql_flag_and_path", "w65_stream_index", "w66_stream_closure"]


def rows(frame):
    frame = frame[sorted(frame.columns)]
    return sorted(tuple(map(str, r)) for r in frame.itertuples(index=False))


@pytest.mark.parametrize("name", SAMPLE)
def test_workload_equals_sql(spark, sf_dir, name):
    from conceptframe.workloads.oracle import ORACLES
    from conceptframe.workloads.queries import QUERIES

    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{sf_dir}/{t}.parquet'")
    assert rows(QUERIES[name](spark, sf_dir).toPandas()) == rows(con.execute(ORACLES[name]).df())


def test_every_workload_has_sql():
    from conceptframe.workloads.oracle import ORACLES
    from conceptframe.workloads.queries import QUERIES

    assert set(QUERIES) == set(ORACLES)


def test_entry(spark):
    import __spark_entry__

    assert __spark_entry__.entry(spark).count() == 50


def test_match_by_index_builds_and_uses_a_term_index(spark, sf_dir, monkeypatch):
    from conceptframe.operators.store import TermIndex
    from conceptframe.workloads.queries import QUERIES

    calls, match = [], TermIndex.match
    monkeypatch.setattr(TermIndex, "match", lambda self, *a: calls.append(self.column) or match(self, *a))
    found = {tuple(r) for r in QUERIES["w39c_exp_match_index"](spark, sf_dir).collect()}
    assert calls == ["diagnosis"] * 3 and found == {tuple(r) for r in QUERIES["w39b_exp_match_probe"](spark, sf_dir).collect()}
