"""The queries over the halos of all orders, against brute force."""

import numpy as np
import pytest

import __spark_entry__ as driver
from shelljoin.operators import catalog
from shelljoin.points import clumped_halos, clumped_particles, uniform_halos, uniform_particles
from shelljoin.shells import FORTY

SF = "/root/testdata/sf0.001"
COUNTED = {
    "shell_count_insertion_tiles": True,
    "shell_count_ghosts_tiles": True,
    "segments_by_files": True,
    "shell_count_packed_k": True,
    "shell_count_packed_u": True,
    "shell_count_packed_open": False,
    "shell_count_grid_u": True,
    "shell_count_halo_index": True,
    "shell_count_scalar_kernel": True,
    "shell_count_insertion_linear": True,
    "shell_count_auto": True,
    "segments_two_ahead": True,
    "stream_shell_count": True,
}


@pytest.fixture(scope="module")
def counts(spark):
    """{(kind, periodic): {halo: counts}} of every order, with the distances of the pairs."""
    orders, lines = (spark.read.parquet(f"{SF}/{t}.parquet") for t in ("orders", "lineitem"))
    out = {}
    for kind, halos, points in (("u", uniform_halos, uniform_particles), ("k", clumped_halos, clumped_particles)):
        h = halos(orders).toPandas()
        p = points(lines).select("x", "y", "z").toPandas().to_numpy()
        for periodic in (True, False):
            d2 = np.zeros((len(h), len(p)), np.int64)
            for a, axis in enumerate("xyz"):
                d = np.abs(h[axis].to_numpy()[:, None] - p[:, a])
                d2 += np.minimum(d, catalog.S - d) ** 2 if periodic else d**2
            shell = np.searchsorted(np.array(FORTY.int_r2), d2, side="right")
            rows = np.stack([np.bincount(x, minlength=41)[:40] for x in shell])
            out[kind, periodic] = dict(zip(h["halo_id"].tolist(), map(tuple, rows.tolist()), strict=True))
    return out


@pytest.mark.parametrize("name", sorted(COUNTED))
def test_every_order_is_counted(spark, counts, name):
    kind = "k" if name in ("shell_count_packed_k", "shell_count_packed_open", "shell_count_halo_index", "shell_count_insertion_linear", "segments_two_ahead", "shell_count_ghosts_tiles", "segments_by_files") else "u"
    want = counts[kind, COUNTED[name]]
    rows = driver.queries()[name](spark, SF).select("halo_id", *FORTY.names).collect()
    assert len(rows) == len(want) == spark.read.parquet(f"{SF}/orders.parquet").count()
    assert {r[0]: tuple(r[1:]) for r in rows} == want


def test_pairs_of_every_order(spark, counts):
    want = {h: sum(c) for h, c in counts["u", True].items()}
    found = driver.queries()["range_search_pairs"](spark, SF).groupBy("halo_id").count().collect()
    assert dict(map(tuple, found)) == {h: n for h, n in want.items() if n}


def test_no_query_leaves_halos_out():
    for name, text in driver.oracle_sql().items():
        assert "AS halo_id" not in text or "FROM orders WHERE o_orderkey %" not in text, name
