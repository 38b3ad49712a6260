import itertools

import pytest

from superstep.matrix import coordinate
from superstep.operators.graph import PropertyGraph
from superstep.sources import entry_files, graphgen
from superstep.streaming import events


def _pairs(df):
    return sorted(map(tuple, df.select("src", "dst").collect()))


@pytest.mark.parametrize("parts", [1, 3])
def test_generated_graphs(spark, parts):
    make = lambda kind, **o: _pairs(graphgen.generate(spark, kind, partitions=parts, **o))
    assert make("path", n=5) == [(0, 1), (1, 2), (2, 3), (3, 4)]
    assert make("ring", n=4) == [(0, 1), (1, 2), (2, 3), (3, 0)]
    assert make("star", n=4) == [(1, 0), (2, 0), (3, 0)]
    assert make("complete", n=30) == list(itertools.combinations(range(30), 2))
    assert make("lollipop", n=3, stick=2) == [(0, 1), (0, 2), (1, 2), (2, 3), (3, 4)]
    assert make("path", n=0) == make("complete", n=1) == make("ring", n=1) == []


def test_skewed_graph_is_the_same_however_it_is_cut(spark):
    one, many = (_pairs(graphgen.generate(spark, "skewed", n=500, degree=6, seed=3, partitions=p)) for p in (1, 7))
    assert one == many and len(one) == 3000
    assert all(0 <= a < 500 and 0 <= b < 500 for a, b in one)
    to_low = sum(b < 50 for _, b in one)
    assert to_low > 1200  # a tenth of the vertices gets 0.1 ** (1 / 3) of the edges
    assert one != _pairs(graphgen.generate(spark, "skewed", n=500, degree=6, seed=4))


def test_generated_pairs_far_out():
    import numpy as np

    k = np.array([0, 1, 2, 10**15, 4 * 10**18 // 8], np.int64)
    a, b = graphgen._pairs(k)
    assert (b * (b - 1) // 2 + a == k).all() and (a < b).all() and (a >= 0).all()


def test_unknown_kind():
    with pytest.raises(ValueError):
        graphgen.edge_count("blob", 3, 3, 3)


def test_entry_files(spark, tmp_path):
    cells = [(0, 2, 1.5), (3, 0, -2.0), (1, 1, 1e-17)]
    a = spark.createDataFrame(cells, "i bigint, j bigint, v double").repartition(3)
    assert entry_files.write_entries(a, f"{tmp_path}/m") == (4, 3, 3)
    assert entry_files.read_sizes(spark, f"{tmp_path}/m") == (4, 3, 3)
    assert sorted(map(tuple, entry_files.read_entries(spark, f"{tmp_path}/m").collect())) == sorted(cells)
    whole = "".join(p.read_text() for folder in sorted((tmp_path / "m").iterdir()) for p in sorted(folder.glob("part-*")))
    assert whole.splitlines()[:2] == [entry_files.BANNER, "4 3 3"] and len(whole.splitlines()) == 5
    assert entry_files.write_entries(a.limit(0), f"{tmp_path}/none", 7, 8) == (7, 8, 0)
    assert entry_files.read_entries(spark, f"{tmp_path}/none").count() == 0
    with pytest.raises(ValueError):
        entry_files.write_entries(a, f"{tmp_path}/small", 2, 2)
    with pytest.raises(Exception, match="null"):
        entry_files.write_entries(spark.createDataFrame([(0, None, 1.0)], "i bigint, j bigint, v double"), f"{tmp_path}/null")


def test_gram_part_and_scale(spark):
    a = spark.createDataFrame([(0, 0, 1.0), (0, 1, 2.0), (1, 1, 3.0), (2, 0, 2.0), (2, 1, -1.0)], "i bigint, j bigint, v double")
    rows = lambda df: sorted(map(tuple, df.select("i", "j", "v").collect()))
    assert rows(coordinate.gram(a)) == rows(coordinate.multiply(a, coordinate.transpose(a)))
    assert (0, 2, 0.0) in rows(coordinate.gram(a, drop_zeros=False))
    assert rows(coordinate.part(a, (1, 3), (1, 2))) == [(0, 0, 3.0), (1, 0, -1.0)]
    assert rows(coordinate.scale(a, 2))[0] == (0, 0, 2.0)


def test_neighbors(spark):
    g = PropertyGraph.from_edges(spark.createDataFrame([(1, 3), (1, 2), (1, 2), (2, 1)], "src bigint, dst bigint"))
    assert sorted(map(tuple, g.neighbors().collect())) == [(1, [2, 3]), (2, [1])]
    with pytest.raises(ValueError):
        g.neighbors(most=1)


def test_components_of_a_stream_that_goes_on(spark, tmp_path):
    """No end is set: the query runs on while edges arrive, stops, and goes on from its checkpoint in a new object."""
    turns = [[(1, 2), (5, 6)], [(6, 7)], [(2, 5), (8, 9)], [(9, 1)]]
    schema, top = "src bigint, dst bigint", f"{tmp_path}/kept"
    put = lambda k: spark.createDataFrame(turns[k], schema).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    found = lambda fold: dict(map(tuple, fold.tables()[0].select("id", "component").collect()))
    put(0)
    source = lambda: spark.readStream.schema(schema).parquet(f"{tmp_path}/in")
    fold = events.component_fold(spark, top)
    assert fold.tables() is None
    q = fold.start(source(), processingTime="100 milliseconds")
    try:
        q.processAllAvailable()
        assert found(fold) == {1: 1, 2: 1, 5: 5, 6: 5}
        put(1)
        q.processAllAvailable()
        assert found(fold) == {1: 1, 2: 1, 5: 5, 6: 5, 7: 5}
    finally:
        q.stop()
    put(2)
    again = events.component_fold(spark, top)
    assert len(found(again)) == 5
    q = again.start(source(), processingTime="100 milliseconds")
    try:
        q.processAllAvailable()
        put(3)
        q.processAllAvailable()
        assert found(again) == dict.fromkeys([1, 2, 5, 6, 7, 8, 9], 1)
    finally:
        q.stop()
    assert len([p for p in (tmp_path / "kept").iterdir() if p.name.startswith("version=")]) == 2
