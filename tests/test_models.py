import pytest

from wavegrid.plans import optimise as O
from wavegrid.plans import schedule as C

GOLD = {(1200, 8): (0.149128, 0.099832, 1, 4), (1200, 24): (0.157066, 0.105181, 1, 2), (3120, 16): (1.039881, 0.659756, 1, 3), (5040, 24): (2.741757, 1.710440, 1, 2)}


def test_published_constants_give_the_reference_values(spark):
    from pyspark.sql import functions as F

    from wavegrid.functions import cost

    found = {(r.ni, r.p): r for r in O.enumerate_bands(O.workloads(spark, [1200, 3120, 5040], [8, 16, 24])).withColumn("strips", F.expr(cost.strips(cost.PUBLISHED))).collect()}
    for k, (strips, bands, sk, si) in GOLD.items():
        r = found[k]
        assert (round(r.strips, 6), round(r.seconds, 6), r.sk, r.si) == (strips, bands, sk, si)


def test_three_optimisers_agree(spark):
    work = O.workloads(spark, [600, 1200], [2, 8], [1, 4])
    key = lambda r: (r.ni, r.nk, r.p)
    a = {key(r): r.seconds for r in O.enumerate_bands(work, divisible=False).collect()}
    b = {key(r): r.seconds for r in O.stationary_bands(work, divisible=False).collect()}
    c = {key(r): r for r in O.geometric_bands(work).collect()}
    assert a.keys() == b.keys() == c.keys()
    for k in a:
        assert b[k] == pytest.approx(a[k], rel=1e-9)
        assert c[k].seconds == pytest.approx(a[k], rel=1e-9)
        assert c[k].relaxed_seconds <= a[k] * (1 + 1e-6)


@pytest.mark.parametrize("ni,nk,p,sk,si,makespan,idle", [(64, 8, 4, 2, 2, 39, 0), (24, 16, 8, 1, 4, 25, 26), (12, 32, 8, 1, 4, 42, 150), (1200, 24, 24, 1, 2, 635, 0)])
def test_simulated_bands(ni, nk, p, sk, si, makespan, idle):
    assert C.simulate_bands(ni, nk, p, sk, si) == (makespan, idle)


def test_interleaving_saves_half_the_latency():
    assert C.simulate_strips(8, 24, True) == 31
    assert C.simulate_strips(8, 24, False) == 8 + 46


def test_tiles_of_both_kinds_hold_every_cell_and_their_waves_advance(spark):
    from pyspark.sql import functions as F

    for branch, tile in (("plane", (1, 4, 5)), ("block", (2, 4, 5))):
        nodes = C.tile_nodes(spark, 11, 9, 5, tile, branch)
        assert nodes.agg(F.sum("cells")).first()[0] == 11 * 9 * 5
        assert C.tile_edges(nodes, branch).agg(F.min(F.expr("w - w0"))).first()[0] >= 1


def test_band_workers_are_the_simulated_ones():
    for ni, nk, p, sk, si in ((64, 8, 4, 2, 2), (24, 16, 8, 1, 4)):
        workers = C.simulate_workers(ni, nk, p, sk, si)
        assert sum(w[2] for w in workers) == C.simulate_bands(ni, nk, p, sk, si)[1]


def test_block_model_against_its_schedule(spark):
    """The number of tiles of the model (latency and share) is near the simulated makespan where nobody waits."""
    from pyspark.sql import functions as F

    from wavegrid.functions import cost

    for ni, nj, nk, tile, array in ((48, 48, 8, (2, 6, 6), (4, 1)), (48, 48, 8, (2, 6, 6), (2, 2))):
        row = spark.createDataFrame([(ni, nj, nk, *tile, *array)], "ni long, nj long, nk long, sk long, si long, sj long, pk long, pi long")
        tiles = row.select(F.expr(f"{cost.block_tiles()} + {cost.block_wait()}")).first()[0]
        assert 0.7 < tiles / C.simulate_array(ni, nj, nk, tile, "block", "ik", array)[0] < 1.3
