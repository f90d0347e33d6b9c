"""The stream gives the batch answer for any split of its input."""

import numpy as np
import pytest

from warpscan.functions import kernels as k
from warpscan.streaming.best_match import Matcher


@pytest.mark.parametrize("norm", ["none", "z"])
@pytest.mark.parametrize("n", [1, 2, 9])
def test_any_split_of_the_input(n, norm):
    rng = np.random.default_rng(n)
    x, q = np.cumsum(rng.normal(size=300)), rng.normal(size=n)
    plan = k.prepare("q", q, "sq", 2, norm)
    w = k.Windows.of(x, n, 300, norm)
    d = k.warp_batch(w.lanes(0, w.count), plan.q, "sq", 2)
    for cuts in ([], [1], list(range(1, 300)), sorted(rng.choice(300, 12, replace=False))):
        m = Matcher(plan)
        for part in np.split(x, cuts):
            m.feed(part)
        assert m.start == int(np.argmin(d)) + 1 and m.best == pytest.approx(d.min()) and m.pos == 300


def test_registered_stream(spark, sf):
    from warpscan import registry

    got = {r.series_id: r for r in registry.QUERIES["stream_best_match"](spark, sf).collect()}
    want = {r.series_id: r for r in registry.QUERIES["best_per_user"](spark, sf).collect()}
    # the very last point of all waits for a later watermark
    assert sum(r.points for r in got.values()) >= 999 and all(r.late == 0 for r in got.values())
    same = sum(got[s].start == r.start and got[s].distance == pytest.approx(r.distance, abs=1e-6) for s, r in want.items())
    assert same >= len(want) - 1


def test_dedup_brings_no_rows_to_the_driver(spark, sf, duck):
    from warpscan import registry

    before = {t.name for t in spark.catalog.listTables()}
    got = registry.QUERIES["stream_dedup"](spark, sf).first().n
    assert got == duck.sql(registry.ORACLES["stream_dedup"]).fetchall()[0][0]
    assert {t.name for t in spark.catalog.listTables()} == before  # no table in the driver's memory
