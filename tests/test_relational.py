import datetime

from subtoken.plans import catalog


def test_range_frames_round_seconds_as_the_sql_does(spark, sf, tmp_path):
    import duckdb

    micros = [400_000, 600_000, 3_600_700_000, 3_601_200_000, 9_000_500_000, 9_001_500_000, 12_601_400_000, 12_601_600_000]
    base = datetime.datetime(2024, 1, 1)
    rows = [(i, base + datetime.timedelta(microseconds=u), i % 2) for i, u in enumerate(micros)]
    spark.createDataFrame(rows, "event_id long, ts timestamp_ntz, user_id long").coalesce(1).write.parquet(str(tmp_path / "events.parquet"))
    for name in "region nation customer supplier part orders lineitem documents embeddings pages benchmark labels conversations".split():
        (tmp_path / f"{name}.parquet").symlink_to(f"{sf}/{name}.parquet")
    c = duckdb.connect()
    c.sql(f"create view events as select * from '{tmp_path}/events.parquet/*.parquet'")
    got = sorted((r.event_id, r.n) for r in catalog.QUERIES["rel_win_range"](spark, str(tmp_path)).collect())
    assert got == sorted(c.sql(catalog.ORACLES["rel_win_range"]).fetchall())
