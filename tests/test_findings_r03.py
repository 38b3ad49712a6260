"""What the third round's findings were about, on small tables."""

import numpy as np
import pytest

from superstep.matrix import dense as D

ENTRY = "i bigint, j bigint, v double"


def brute(a, b):
    """Cells of the product of lists of entries, without zeros."""
    out = {}
    for i, k, x in a:
        for m, j, y in b:
            if k == m:
                out[i, j] = out.get((i, j), 0.0) + x * y
    return {c: v for c, v in out.items() if v}


def never(*_):
    raise AssertionError("a block was filled in")


@pytest.mark.parametrize("name, few", [("multiply_sparse_blocks", False), ("multiply_sparse_blocks", True), ("multiply_by_blocks", False)])
def test_sparse_products_fill_in_no_blocks(spark, monkeypatch, name, few):
    """Indices far apart, whose blocks hold an entry or two; entries of one cell, cells that cancel, entries without a partner, an index or a value."""
    monkeypatch.setattr(D, "gemm", never)
    monkeypatch.setattr(D, "TASK_ENTRIES", 60, raising=False)
    rng = np.random.default_rng(9)
    far = rng.integers(0, 1 << 40, 40)
    outer = far[:3] if few else far  # with few rows and columns sums are sent
    side = lambda n: [(int(rng.choice(outer)), int(rng.choice(far[-8:])), float(rng.integers(-3, 4)) / 2) for _ in range(n)]
    a, b = side(250), [(k, j, v) for j, k, v in side(250)] + [(7, 7, 1.0)]
    df = lambda x: spark.createDataFrame([*x, (1, int(far[-1]), None), (int(far[-1]), None, 2.0)], ENTRY)
    rows = getattr(D, name)(df(a), df(b), 128).collect()
    assert {(r.i, r.j): r.v for r in rows} == brute(a, b) and len(rows) == len(brute(a, b))


def test_sizes_may_be_named(spark):
    a, b = [(0, 5, 2.0), (300, 5, 3.0)], [(5, 0, 4.0), (5, 1, 0.5)]
    found = D.multiply_sparse_blocks(spark.createDataFrame(a, ENTRY), spark.createDataFrame(b, ENTRY), 128, 6, 2, 301)
    assert {(r.i, r.j): r.v for r in found.collect()} == brute(a, b)


@pytest.mark.parametrize("held", [16, 16 * 40, 1 << 24])
def test_cells_come_in_whole_rows(monkeypatch, held):
    monkeypatch.setattr(D, "HELD_CELLS", held)
    rng = np.random.default_rng(10)
    side = lambda n, top: [rng.integers(0, 12, n), rng.integers(-top, top, n), rng.integers(-2, 3, n).astype(float)]
    for top in (6, 10**12):
        left, right = side(200, top), side(150, top)
        got, seen = {}, set()
        for i, j, v in D._cells(left, right):
            assert not seen & set(i.tolist()) and (np.diff(i) >= 0).all()
            seen |= set(i.tolist())
            got |= {(int(a), int(b)): float(c) for a, b, c in zip(i, j, v, strict=True)}
        assert got == brute(list(zip(left[1].tolist(), left[0].tolist(), left[2], strict=True)), list(zip(right[0].tolist(), right[1].tolist(), right[2], strict=True)))


@pytest.mark.parametrize("x", [[], [5], [-3, 250], [2**40, 2**40 + 70000], [-(2**63), 2**63 - 1], [2**31 - 1, 2**31], [1.0, -2.0], [0.5, float("inf"), float("nan")], [1e300, 2.0], [2.0**60]])
def test_packed_numbers_come_back(x):
    kind = float if x and isinstance(x[0], float) else np.int64
    assert np.array_equal(D._unpacked(D._packed(np.array(x, kind))), np.array(x, kind), equal_nan=kind is float)


@pytest.mark.parametrize("how", ["join", "grid", "replicate", "pruned"])
@pytest.mark.parametrize("named", [False, True])
def test_blocks_keep_their_filled_cells_only(spark, monkeypatch, how, named):
    """Blocks cut off at the ends, cells with several entries, and rows of blocks that come in several parts; joined ones are never filled in."""
    if how == "join":
        monkeypatch.setattr(D, "gemm", never)
    monkeypatch.setattr(D, "TASK_ENTRIES", 60)
    rng = np.random.default_rng(11)
    side = lambda n, rows, cols: [(int(rng.integers(rows)), int(rng.integers(cols)), float(rng.integers(-2, 3))) for _ in range(n)]
    a, b = side(200, 43, 61), side(150, 61, 38)
    x, y = (D.entries_to_blocks(spark.createDataFrame(m, ENTRY), *shape, 5, sparse=True) for m, shape in ((a, (43, 61)), (b, (61, 38))))
    assert sum(len(r.data) for r in x.collect()) == len({m[:2] for m in a})
    assert np.array_equal(D.to_local(D.blocks_to_entries(D.dense_blocks(x), 5), 43, 61), D.to_local(D.blocks_to_entries(x, 5), 43, 61))
    assert np.array_equal(D.to_local(D.blocks_to_entries(D.transpose_blocks(x), 5), 61, 43), D.to_local(D.blocks_to_entries(x, 5), 43, 61).T)
    blocks = D.block_multiply(x, y, how, shape=(9, 13, 8, 25) if named else None, filled=200 if named else None)
    kept = {(r.bi, r.bj): (r.nr, r.nc) for r in blocks.collect()}
    assert all(size == (3 if bi == 8 else 5, 3 if bj == 7 else 5) for (bi, bj), size in kept.items()) and len(kept) == blocks.count()
    assert {(r.i, r.j): r.v for r in D.blocks_to_entries(blocks, 5).collect()} == brute(a, b)


def test_supply_blocks_are_sparse_where_few_cells_are_filled(spark, monkeypatch):
    from test_findings_r02 import check_sql

    monkeypatch.setattr(D, "gemm", never)
    monkeypatch.setattr(D, "DENSE_FROM", 10.0)
    check_sql(spark, "w_m09_block_supply")


def test_matrices_that_do_not_meet(spark):
    a, b = [(0, 1, 2.0), (3, 2, 1.0)], [(5, 0, 4.0)]
    assert D.multiply_sparse_blocks(spark.createDataFrame(a, ENTRY), spark.createDataFrame(b, ENTRY), 2).collect() == []


def test_product_grows_without_moving_products(spark, tmp_path, monkeypatch):
    """Batches with cells that cancel and cells that are there before; no join makes pairs, and a batch's cut is its packets, not its rows."""
    from superstep import measures
    from superstep.streaming import events as E

    seen, was = [], E.cut
    monkeypatch.setattr(E, "cut", lambda df: (seen.append(df.columns), was(df))[1])
    monkeypatch.setattr(D, "TASK_ENTRIES", 20)
    rng = np.random.default_rng(12)
    batches = [[(int(rng.integers(30)) * 997, int(rng.integers(6)), float(rng.integers(-2, 3))) for _ in range(60)] for _ in range(3)]
    batches.append([(i, j, -v) for i, j, v in batches[0]])
    state = None
    for n, batch in enumerate(batches):
        a, c = E.merge_product(state, spark.createDataFrame(batch, ENTRY), keep=lambda df: df)
        assert not any(k for name, k in measures.plan_report(c).items() if name.endswith("Join"))
        for k, table in enumerate((a, c)):
            table.write.parquet(f"{tmp_path}/{n}/{k}")
        state = tuple(spark.read.parquet(f"{tmp_path}/{n}/{k}") for k in range(2))
        so_far = [x for b in batches[: n + 1] for x in b]
        rows = state[1].collect()
        assert {(r.i, r.j): r.v for r in rows} == brute(so_far, [(j, i, v) for i, j, v in so_far]) and len({(r.i, r.j) for r in rows}) == len(rows)
    cells = {}
    for i, j, v in [x for b in batches[1:3] for x in b]:
        cells[i, j] = cells.get((i, j), 0.0) + v
    assert {(r.i, r.j): r.v for r in state[0].collect()} == {at: v for at, v in cells.items() if v}
    assert seen == [["at", "side", "k", "o", "v"]] * 4
