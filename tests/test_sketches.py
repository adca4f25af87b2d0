import numpy as np
import pytest
from netgen import contacts, network
from pyspark.sql import functions as F

from chanreach.functions import hll
from chanreach.functions.hashing import split_bits
from chanreach.operators import exact, measures, oracle, sketches
from chanreach.plans import timegrid


def rows_of(df):
    return sorted(map(tuple, df.collect()))


def test_bits(spark):
    cell, rank = split_bits(F.lit(0b1110100110010110).cast("long"), 2, 16)
    assert spark.range(1).select(cell.alias("c"), rank.alias("r")).first()[:] == (3, 2)
    cell, rank = split_bits(F.lit(0b1100000000000000).cast("long"), 2, 16)
    assert spark.range(1).select(cell.alias("c"), rank.alias("r")).first()[:] == (3, 15)


def test_staircase_example(spark):
    # inserted from last to first: cells and ranks of five items
    cells, ranks = {"a": 1, "b": 3, "c": 3, "d": 2, "e": 2}, {"a": 3, "b": 1, "c": 2, "d": 2, "e": 1}
    seq = [("a", 6), ("b", 5), ("a", 4), ("c", 3), ("d", 2), ("e", 1)]
    df = spark.createDataFrame([(0, cells[x], ranks[x], t) for x, t in seq], sketches.STAIRCASE)
    assert rows_of(sketches.staircase(df)) == [(0, 1, 3, 4), (0, 2, 1, 1), (0, 2, 2, 2), (0, 3, 2, 3)]
    other = spark.createDataFrame([(0, 0, 5, 1), (0, 1, 3, 2), (0, 2, 4, 3), (0, 3, 1, 4)], sketches.STAIRCASE)
    assert rows_of(sketches.merge(sketches.staircase(df), other)) == [(0, 0, 5, 1), (0, 1, 3, 2), (0, 2, 1, 1), (0, 2, 2, 2), (0, 2, 4, 3), (0, 3, 2, 3)]
    grown = spark.createDataFrame([], sketches.STAIRCASE)
    for x, t in seq:
        grown = sketches.add(grown, 0, cells[x], ranks[x], t)
    assert rows_of(grown) == rows_of(sketches.staircase(df))


@pytest.mark.parametrize("seed", [1, 2])
@pytest.mark.parametrize("tie", ["strict", "rank"])
def test_scan_loses_nothing_against_hashing_exact_sets(spark, seed, tie):
    net = network(spark, contacts(seed, nodes=12, m=40, times=60, distinct=False), tie)
    for slabs, shards in ((1, 1), (3, 4)):
        grid = timegrid.plan(net.df, 11, slabs=slabs, shards=shards)
        pairs = exact.reach_summary(net, 11)
        assert rows_of(sketches.reach_staircase(net, 11, 4, grid=grid)) == rows_of(sketches.from_summary(pairs, 4))
        want = hll.build(pairs.select(F.col("src").alias("node"), "dst"), ["node"], "dst", 4)
        assert rows_of(sketches.reach_registers(net, 11, 4, grid=grid)) == rows_of(want)


def test_estimator(spark):
    for n in (10, 1000, 50_000):
        regs = hll.build(spark.range(n).select(F.lit(1).alias("g"), "id"), ["g"], "id", 9)
        est = hll.estimate(regs, ["g"], 9).first()["est"]
        assert abs(est - n) <= 4 * hll.standard_error(9) * n + 1
        ranks = np.zeros((1, 512), dtype=np.int64)
        for r in regs.collect():
            ranks[0, r["cell"]] = r["rank"]
        assert abs(hll.estimate_array(ranks)[0] - est) < 1e-6 * n
        assert rows_of(hll.unpack(hll.pack(regs, ["g"], 9), ["g"])) == rows_of(regs)
    half = hll.build(spark.range(500).select("id"), [], "id", 9)
    both = hll.build(spark.range(250, 1000).select("id"), [], "id", 9)
    assert rows_of(hll.merge(half, both)) == rows_of(hll.build(spark.range(1000).select("id"), [], "id", 9))


def test_staircases_are_short(spark, sf):
    from chanreach.sources import networks as nets

    st = sketches.reach_staircase(nets.events_direct(spark, sf), None, 4)
    r = measures.staircase_length(st).first()
    assert r["mean"] <= measures.harmonic(100) and r["longest"] <= 62


def test_oracles(spark, tmp_path):
    net = network(spark, contacts(5, nodes=20, m=60, times=90))
    pairs = exact.reach_summary(net, 20)
    want = {r["dst"] for r in pairs.where("src in (1, 2)").collect()}
    assert oracle.ExactOracle(pairs).spread([1, 2]) == len(want) and oracle.ExactOracle(pairs).spread([]) == 0
    regs = sketches.reach_registers(net, 20, 9)
    assert abs(oracle.SketchOracle(regs, 9).spread([1, 2]) - len(want)) <= 0.2 * len(want) + 1
    near = oracle.LocalOracle(regs, 9)
    for seeds in ([1, 2], [5], [3, 999], [999], []):
        assert abs(near.spread(seeds) - oracle.SketchOracle(regs, 9).spread(seeds)) < 1e-9
    with pytest.raises(ValueError):
        oracle.LocalOracle(regs, 9, max_bytes=10)
    oracle.save(regs, 9, str(tmp_path / "packed"))
    assert rows_of(oracle.load(spark, str(tmp_path / "packed"))) == rows_of(regs)
