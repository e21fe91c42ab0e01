import duckdb
import pytest

from tidemine.queries import oracle_sql, queries

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
CHOSEN = ["baskets_w1", "baskets_w5", "mine_w1", "mine_segment_w6", "lattice_pairs_noprune_w6", "lattice_triples_noprune_w6", "rules_exact_w6", "worked_example", "guarantee_changing", "crossings", "ceiling_steps", "attached_thresholds", "dense_index_orders", "stream_windows_session", "join_self_pairs", "window_running"]


def plain(v):
    return round(v, 9) if isinstance(v, float) else v


@pytest.mark.parametrize("name", CHOSEN)
def test_query_gives_the_rows_of_its_sql(spark, sf, name):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    df = queries()[name](spark, sf)
    columns = sorted(df.columns)
    got = sorted(tuple(plain(r[c]) for c in columns) for r in df.collect())
    cur = con.execute(oracle_sql()[name])
    names = [d[0] for d in cur.description]
    want = sorted(tuple(plain(r[names.index(c)]) for c in columns) for r in cur.fetchall())
    assert sorted(names) == columns
    assert got == want


def test_every_sql_has_its_query():
    assert set(oracle_sql()) <= set(queries())


def test_only_what_a_measure_needs_is_mined(spark, sf, monkeypatch):
    """Widths are told by the lattices alone; the large sets of other measures are the same whatever mines them."""
    from tidemine.plans import miner
    from tidemine.queries import MINED, _snapshots, _stored

    modes = []
    mine = miner.mine
    monkeypatch.setattr(miner, "mine", lambda baskets, sigma, mode="block", **more: modes.append(mode) or mine(baskets, sigma, mode, **more))
    for name in ("interval_width", "width_below"):
        assert queries()[name](spark, sf).count() == 3
    assert not modes
    snapshots, frequent = _snapshots(spark, sf, "w3")
    assert modes == ["segment"] and snapshots.select("at_tx").distinct().count() == 3
    assert sorted(map(tuple, frequent.collect())) == sorted(map(tuple, mine(_stored("w3", spark, sf), MINED["w3"][0], "block").frequent.collect()))
