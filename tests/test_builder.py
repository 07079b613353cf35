from quartets import registry
from quartets.operators import contraction, schedule
from quartets.plans import brand


def test_builder_renumbers_and_steals(spark, sf_dir, monkeypatch):
    seen, real = {}, contraction.local_buffers

    def spy(quartets, region, density, *key):
        seen.update(quartets=quartets, region=region, density=density, key=key)
        return real(quartets, region, density, *key)

    monkeypatch.setattr(contraction, "local_buffers", spy)
    q = registry.queries()
    got, want = ({(r.i, r.j): r.v for r in q[name](spark, sf_dir).collect()} for name in ("fock_build_grid", "wl_brand_tensor"))
    assert got == want
    assert seen["key"] == ("worker", "sub", "ran")
    # shells follow their places
    places = {r.atom: (r.x, r.y, r.z) for r in brand.places(spark, sf_dir).collect()}
    cell = {m: tuple(int((x - min(p[k] for p in places.values())) // brand.CELL) for k, x in enumerate(at)) for m, at in places.items()}
    new = {m: k + 1 for k, m in enumerate(sorted(places, key=lambda m: (cell[m], m)))}
    assert sorted(new) == list(range(1, 26)) and any(m != k for m, k in new.items())
    assert {(r.i, r.j): r.v for r in seen["density"].collect()} == {(new[r.i], new[r.j]): r.v for r in brand.density(spark).collect()}
    # tasks are run by others than their owners, by copies of the owners' regions
    by = {(r.worker, r.ran) for r in seen["quartets"].select("worker", "ran").distinct().collect()}
    assert any(w != r for w, r in by)
    blocks: dict = {}
    for r in seen["region"].collect():
        blocks.setdefault((r.worker, r.ran), set()).add((r.row, r.col))
    assert blocks.keys() == by and all(len({frozenset(v) for (w, _), v in blocks.items() if w == k}) == 1 for k, _ in by)


def test_runners_by_hand(spark):
    work = spark.createDataFrame([(0, 1, n, 5) for n in range(4)] + [(1, 2, 0, 1)], "worker int, m int, n int, cost long")
    got = {(r.worker, r.m, r.n): r.ran for r in schedule.runners(work, 1, 2).collect()}
    # the second worker has one short task, then takes two of the three that are left from the back
    assert got == {(0, 1, 0): 0, (0, 1, 1): 0, (0, 1, 2): 1, (0, 1, 3): 1, (1, 2, 0): 1}
