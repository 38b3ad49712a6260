import numpy as np
import pytest

from superstep import baselines
from superstep.matrix import coordinate as C
from superstep.matrix import dense as D


@pytest.fixture(scope="module")
def ab(spark):
    make = lambda x: spark.createDataFrame([(i, j, float(v)) for (i, j), v in x.items()], "i bigint, j bigint, v double")
    return make({(0, 0): 1, (0, 2): 2, (1, 1): 3, (2, 0): -1}), make({(0, 1): 4, (2, 1): -2, (1, 0): 5, (2, 2): 6})


WANT = [(0, 2, 12.0), (1, 0, 15.0), (2, 1, -4.0)]
got = lambda df: sorted((r.i, r.j, r.v) for r in df.collect())


@pytest.mark.parametrize("how", ["join", "broadcast", "salted"])
def test_entries(ab, how):
    assert got(C.multiply(*ab, strategy=how)) == WANT
    assert len(got(C.multiply(*ab, strategy=how, drop_zeros=False))) == 4


def test_baselines(ab):
    assert baselines.rdd_product(*ab) == WANT
    assert C.pair_products(*ab).first()["pairs"] == 5
    with pytest.raises(ValueError):
        C.multiply(*ab, a_cols=3, b_rows=4)


@pytest.mark.parametrize("size", [1, 2, 3])
@pytest.mark.parametrize("how", ["replicate", "pruned", "join", "grid"])
def test_blocks(ab, size, how):
    a, b = (D.entries_to_blocks(x, 3, 3, size) for x in ab)
    assert got(D.blocks_to_entries(D.block_multiply(a, b, how), size)) == WANT


def test_block_checks(ab):
    a = D.entries_to_blocks(ab[0], 3, 3, 2)
    with pytest.raises(ValueError):
        D.block_multiply(a.unionByName(a), a)
    with pytest.raises(ValueError):
        D.block_multiply(D.entries_to_blocks(ab[0], 3, 3, 3), a)


def test_inner_sizes_must_agree(spark):
    make = lambda r, c: spark.createDataFrame([(i, j, 1.0) for i in range(r) for j in range(c)], "i bigint, j bigint, v double")
    a, b = D.entries_to_blocks(make(2, 3), 2, 3, 1), D.entries_to_blocks(make(4, 2), 4, 2, 1)
    with pytest.raises(ValueError):
        D.block_multiply(a, b)
    with pytest.raises(ValueError):
        D.block_multiply(a, a, inner=(3, 2))
    empty_end = D.entries_to_blocks(make(2, 3), 2, 4, 1)
    assert got(D.blocks_to_entries(D.block_multiply(empty_end, b, inner=(4, 4)), 1)) == [(i, j, 3.0) for i in range(2) for j in range(2)]


@pytest.mark.parametrize("how", ["replicate", "pruned", "join", "grid"])
def test_many_inner_blocks(spark, how, monkeypatch):
    """40 inner blocks: partial products are added up in levels, and a task of the grid holds a range of them."""
    monkeypatch.setattr(D, "FOLD", 4)
    rng = np.random.default_rng(2)
    x, y = rng.integers(-3, 4, (3, 80)).astype(float), rng.integers(-3, 4, (80, 4)).astype(float)
    df = lambda m: spark.createDataFrame([(int(i), int(j), float(m[i, j])) for i, j in zip(*np.nonzero(m), strict=True)], "i bigint, j bigint, v double")
    a, b = D.entries_to_blocks(df(x), 3, 80, 2), D.entries_to_blocks(df(y), 80, 4, 2)
    found = D.blocks_to_entries(D.block_multiply(a, b, how, inner=(80, 80)), 2)
    z = x @ y
    assert got(found) == sorted((int(i), int(j), float(z[i, j])) for i, j in zip(*np.nonzero(z), strict=True))
    assert np.array_equal(D.to_local(found, 3, 4), z)
    assert {r.i: r.row for r in D.entries_to_rows(df(x), 80).collect()} == {i: x[i].tolist() for i in range(3)}


def test_gram_of_columns_and_density(ab):
    a = ab[0]
    assert got(C.gram(a, of="columns")) == got(C.multiply(C.transpose(a), a))
    assert got(D.multiply_by_blocks(*ab, size=2, sparse=True)) == got(D.multiply_by_blocks(*ab, size=2, sparse=False)) == got(D.multiply_by_blocks(*ab, size=2)) == WANT


@pytest.mark.parametrize("kernel", ["level1", "level2", "level3", "expr"])
def test_rows_times_local(spark, kernel):
    m = np.arange(12.0).reshape(3, 4)
    rows = spark.createDataFrame([(i, x.tolist()) for i, x in enumerate(np.eye(3) * 2)], "i bigint, row array<double>")
    out = D.row_times_local(rows, m, kernel)
    assert np.allclose([r.row for r in out.orderBy("i").collect()], 2 * m)
    assert "Exchange" not in out._jdf.queryExecution().executedPlan().toString()
