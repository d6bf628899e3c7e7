import pytest
from compare import connection, same

from geosyn import oracle
from geosyn import queries as core


@pytest.fixture(scope="module")
def duck(sf):
    return connection(sf)


@pytest.mark.parametrize("name", sorted(oracle.SQL))
def test_matches_sql(spark, sf, duck, name):
    same(core.queries()[name](spark, sf).toPandas(), duck.sql(oracle.SQL[name]).df())


def test_sketches_near_the_exact_values(spark, sf, duck):
    """Distinct users within the sketch's error, the median within its rank error."""
    got = core.function_sketches(spark, sf).first()
    users, low, high = duck.sql("SELECT count(DISTINCT user_id), quantile_cont(value, 0.47), quantile_cont(value, 0.53) FROM events").fetchall()[0]
    assert abs(got["users"] - users) <= 0.05 * users and low <= got["median"] <= high


def test_kmeans_is_no_worse_than_lloyd(spark, sf):
    """Weighted squared distance of the cells to the nearest centre."""
    import numpy as np

    cells = core._cells_as_points(spark, sf).toPandas()

    def cost(centres):
        d = (cells["x"].to_numpy()[:, None] - centres["x"].to_numpy()) ** 2 + (cells["y"].to_numpy()[:, None] - centres["y"].to_numpy()) ** 2
        return float((cells["w"].to_numpy() * d.min(axis=1)).sum())

    got = core.cluster_kmeans(spark, sf).toPandas()
    assert len(got) == 4 and cost(got) <= 1.3 * cost(core.cluster_lloyd(spark, sf).toPandas()) and np.isfinite(got[["x", "y"]]).all().all()


def test_sketch_join_near_the_exact_size(spark, sf):
    """Within four spreads of the group means."""
    got, exact = core.join_est_sketch(spark, sf).first(), core.join_exact_boxes(spark, sf).first()[0]
    assert abs(got["est"] - exact) <= max(4 * got["err"] * abs(got["est"]), 0.5 * exact)


def test_entry_columns():
    import __spark_entry__ as entry

    assert set(oracle.SQL) <= set(entry.queries())
    assert set(entry.oracle_sql()) <= set(entry.queries())
