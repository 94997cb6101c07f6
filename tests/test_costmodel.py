"""The model against the recomputed tables and the published anchors."""

from __future__ import annotations

from dataclasses import replace

import pytest

from ballast.config import Machine
from ballast.plans import advisor, costmodel, network

M = Machine()


@pytest.mark.parametrize(
    ("sigma", "static", "relocate", "spread"),
    [(0.0, 5.12, 5.12, 8.20), (0.3, 6.78, 6.11, 8.20), (0.5, 8.64, 7.40, 8.20), (0.8, 16.92, 13.81, 8.20), (1.0, 201.56, 152.78, 8.20)],
)
def test_skew_sweep(sigma, static, relocate, spread):
    got = [costmodel.total(m, sigma, M) for m in ("static", "relocate", "interleave", "local_first")]
    assert got == pytest.approx([static, relocate, spread, spread], abs=0.011)


@pytest.mark.parametrize(("net", "row"), [(0.25e6, (149.87, 190.19, 100.44, 54.34)), (1e6, (43.47, 49.05, 26.61, 17.43)), (4e6, (16.92, 13.81, 8.20, 8.20))])
def test_network_sweep(net, row):
    m = replace(M, network=net)
    assert [costmodel.total(k, 0.8, m) for k in ("static", "relocate", "interleave", "local_first")] == pytest.approx(row, abs=0.011)


def test_disk_sweep_and_savings():
    for disk, static, local in ((0.25e6, 270.65, 131.22), (2e6, 33.83, 16.40)):
        m = replace(M, disk=disk)
        assert costmodel.total("static", 0.8, m) == pytest.approx(static, abs=0.011)
        assert costmodel.total("local_first", 0.8, m) == costmodel.total("interleave", 0.8, m) == pytest.approx(local, abs=0.011)


def test_hot_shares_and_crossovers():
    assert [100 * costmodel.hot_share(s, 64) for s in (0.2, 0.45, 0.8)] == pytest.approx([1.94, 2.8, 7.3], abs=0.06)
    assert costmodel.crossover("relocate", "static", M) == pytest.approx(0.222, abs=0.002)
    assert 0.45 <= costmodel.crossover("local_first", "static", M) <= 0.52
    assert costmodel.crossover("local_first", "relocate", M) == pytest.approx(0.577, abs=0.002)


def test_shape():
    grid = [i / 50 for i in range(51)]
    for m in ("static", "relocate"):
        t = [costmodel.total(m, s, M) for s in grid]
        assert t == sorted(t)
    assert len({round(costmodel.total("local_first", s, M), 9) for s in grid}) == 1
    assert all(costmodel.total("relocate_gated", s, M) <= min(costmodel.total("static", s, M), costmodel.total("relocate", s, M)) + 1e-9 for s in grid)
    assert costmodel.cpu_rate_to_match_disk(M) == 20e6
    slow = replace(M, network=1e6)
    assert costmodel.total("local_first", 0.8, slow) < costmodel.total("interleave", 0.8, slow)


def test_frame_equals_numbers(spark):
    rows = costmodel.evaluate(costmodel.grid(spark, sigmas=[0.0, 0.35, 0.8]), M).collect()
    assert len(rows) == 15
    for r in rows:
        assert r["total"] == pytest.approx(costmodel.total(r["method"], r["sigma"], M))


def test_advisor():
    pick = lambda s, rule="paper", f=0.0, m=M: advisor.choose(advisor.Stats(s, f), m, rule)
    assert [pick(s) for s in (0.1, 0.4, 0.8)] == ["static", "relocate", "local_first"]
    assert pick(0.8, f=0.9) == "interleave" and pick(0.8, f=0.9, m=replace(M, network=1e6)) == "local_first"
    assert pick(0.1, "model") == "static" and pick(0.4, "model") == "relocate" and pick(0.9, "model") == "local_first"
    assert pick(0.0, "minimax") in ("local_first", "interleave")


def test_rounds(spark):
    rounds = network.shift_rounds(spark, 4).collect()
    assert len({(r["from_node"], r["to_node"]) for r in rounds}) == 16
    assert all(r["senders"] == r["receivers"] == 4 for r in network.check_rounds(network.shift_rounds(spark, 4)).collect())
    parts = network.split_ports(spark, 8, [4, 4]).collect()
    assert len(parts) == 32 and all(r["from_node"] // 4 == r["to_node"] // 4 for r in parts)
