"""Published constants and small identities of the plan."""

import pytest

from blockinv.plans import planner


def test_recursion_and_jobs_of_the_published_matrices():
    assert [planner.job_count(n, 3200)["total"] for _, n in planner.ORDERS] == [9, 17, 17, 33, 9]
    assert planner.depth(2**15, 2**11) == 4 and planner.file_count(4, 64) == 496
    assert planner.iterations(100_000, 3200, "block_lu") == 32 and planner.iterations(100_000, 3200, "qr") == 100_000
    assert planner.jobs_gauss_jordan(25) == 25


def test_flattened_tree_covers_all_tiles_in_order():
    for n, nb, tile in ((25, 10, 5), (17, 4, 3), (320, 50, None), (1600, 50, None), (5, 8, None)):
        steps = planner.flatten(planner.build(n, nb, tile))
        leaves = [s for s in steps if s.kind == "leaf"]
        assert leaves[0].lo == 0 and all(a.hi == b.lo for a, b in zip(leaves, leaves[1:]))
        assert len([s for s in steps if s.kind == "update"]) == len(leaves) - 1
    assert len(planner.flatten(planner.build(1600, 50))) + 2 == 63 + 2
    with pytest.raises(ValueError):
        planner.build(10, 0)
    with pytest.raises(ValueError):
        planner.build(4, 2, 9)


def test_grid_reads_and_dealing():
    assert [planner.grid(m) for m in (4, 16, 64, 128, 12, 7)] == [(2, 2), (4, 4), (8, 8), (16, 8), (4, 3), (7, 1)]
    assert planner.multiply_reads(10, 64, "strip") == 65 * 100 and planner.multiply_reads(10, 64, "wrap") == 16 * 100
    assert planner.deal_cyclic(6, 4) == [0, 1, 2, 3, 0, 1] and planner.deal_contiguous(6, 3) == [0, 0, 1, 1, 2, 2]
    assert {planner.cyclic_owner(i, j, 4, 2) for i in range(8) for j in range(8)} == set(range(8))
    assert [r for _, r in planner.worker_roles(4)] == ["L2", "L2", "U2", "U2"]
    f1, f2, s = planner.grid3(10_000, 3_000_000)
    assert 3 * (10_000 / f1) * (10_000 / f2) <= 3.1e6 and s == f1


def test_costs_add_up_as_derived():
    n, m0 = 1.0, 64
    ours, inv = planner.lu_cost(n, m0), planner.inv_cost(n, m0)
    assert abs(ours["mults"] + inv["mults"] - n**3) < 1e-12
    assert ours["read"] == ours["transfer"] == (64 + 16 + 16) / 4 + 3 and ours["write"] == 1.5
    assert inv["read"] == (64 + 16) / 2 and inv["transfer"] == inv["read"] + 2
    assert planner.page_misses(100, 512, "T") < planner.page_misses(100, 512, "N")
    assert planner.mpi_lu_cost(1, 64)["transfer"] == pytest.approx(128 / 3)
