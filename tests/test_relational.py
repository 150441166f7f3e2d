import __spark_entry__ as E
from wavegrid.sources import grids as G


def test_asof_fill_takes_every_user(spark):
    have = {(r.j, r.i): r.v for r in G.grid_cells(spark, E.SMALL, "g2", dense=False).collect()}
    users = {r.user_id for r in spark.read.parquet(f"{E.SMALL}/events.parquet").select("user_id").distinct().collect()}
    assert len(users) > 8
    want = {}
    for j in users:
        v = None
        for i in range(720):
            v = have.get((j, i), v)
            if v is not None:
                want[j, i] = v
    got = E.queries()["op_asof_fill"](spark, E.SMALL).collect()
    assert len(got) == len(want) and {(r.j, r.i): r.v for r in got} == want
