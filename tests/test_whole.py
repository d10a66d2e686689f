"""Queries that must cover everything they are about."""

import duckdb
import pytest

from roomflow import catalogue
from roomflow import oracles as o
from roomflow.plans.workloads import workload
from roomflow.sources.space import share

LISTS = [f"join_list_sizes_{p}_{k}_all" for p in ("corridor", "lattice") for k in ("coarse", "fine")]
FLOWS = ["snapshot_presence_all", "snapshot_area_bounds_all", "interval_presence_all", "interval_presence_arrow_all", "interval_flow_all", "presence_envelope", "flow_timeline_all", "dwell_presence_all"]


@pytest.mark.parametrize("name", [*LISTS, "walk_distances_all"])
def test_every_place(spark, sf, name):
    places = {r.poi_id for r in workload(spark, sf).pois.collect()}
    assert {r.poi_id for r in catalogue.QUERIES[name](spark, sf).select("poi_id").distinct().collect()} == places


@pytest.mark.parametrize("name", FLOWS)
def test_places_beyond_the_share(spark, sf, name):
    pois = workload(spark, sf).pois
    some = {r.poi_id for r in share(pois, 10).collect()}
    assert len({r.poi_id for r in catalogue.QUERIES[name](spark, sf).select("poi_id").distinct().collect()} - some) > 0.5 * (pois.count() - len(some))


@pytest.mark.parametrize("kind", ["coarse", "fine"])
def test_pairs_of_every_place(spark, sf, kind):
    for plan in ("corridor", "lattice"):
        pairs = catalogue.QUERIES[f"box_false_positives_{plan}_{kind}_all"](spark, sf).first().pairs
        sizes = catalogue.QUERIES[f"join_list_sizes_{plan}_{kind}_all"](spark, sf).groupBy().sum("list_size").first()[0]
        assert pairs == sizes


def test_walks_of_two_readers(spark, sf):
    sql = o.base().replace("part WHERE", f"'{sf}/part.parquet' WHERE").replace("FROM events", f"FROM '{sf}/events.parquet'") + o.WALKS
    want = {r[:4]: r[4] for r in duckdb.execute(sql + " SELECT device_id, poi_id, px, py, walk FROM walk WHERE device_id IN (7, 120)").fetchall()}
    got = {tuple(r)[:4]: r.walk for r in catalogue.QUERIES["walk_distances_all"](spark, sf).where("device_id IN (7, 120)").collect()}
    assert got.keys() == want.keys() and all(got[k] == pytest.approx(want[k], rel=1e-9) for k in want)


@pytest.mark.parametrize("size", ["sf0.001", "sf0.01"])
def test_bounds_prune(spark, size):
    """On all places bounds spare work: places are not evaluated, and with few objects groups are
    not opened, lists not built and regions not derived."""
    for r in catalogue.QUERIES["bounded_work"](spark, f"/root/testdata/{size}").collect():
        assert 0 < r.evaluated and (r.evaluated < r.places or r.run == "instant_merge") and r.pruned == r.places - r.evaluated and r.lists <= r.places and r.derived <= r.objects, r
        if size == "sf0.001" and r.run in ("instant_meet", "instant_area"):
            assert r.opened < r.groups / 2 and r.lists < r.places / 2 and r.derived < r.objects, r


def test_every_sweep_bounded():
    assert len(catalogue.SWEEPS) == 13 and all(catalogue.ORACLES[f"sweep_{n}_bounded"] == catalogue.ORACLES[f"sweep_{n}"] for n in catalogue.SWEEPS)
