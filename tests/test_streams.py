import datetime
import os
import time

from test_miners import rows
from vertimine.operators.frequent import mine_frequent
from vertimine.streaming import baskets as S

FORM = "event_id long, ts timestamp, user_id long, event_type string"


def at(day, hour=1):
    return datetime.datetime(2024, 1, day, hour)


def test_late_rows_are_counted_and_copies_dropped(spark, tmp_path):
    first = [(1, at(1), 7, "a"), (2, at(1, 2), 7, "b"), (3, at(5), 7, "a"), (4, at(5, 3), 8, "b")]
    second = [(8, at(5, 4), 9, "a")]  # a batch's late rows are those behind the watermark of the batch before
    third = [(4, at(5, 3), 8, "b"), (5, at(1, 4), 7, "c"), (6, at(2), 8, "c"), (7, at(9), 8, "a")]
    folder = tmp_path / "events"
    folder.mkdir()
    for k, batch in enumerate((first, second, third)):
        spark.createDataFrame(batch, FORM).coalesce(1).write.parquet(str(tmp_path / f"w{k}"))
        name = next(f for f in os.listdir(tmp_path / f"w{k}") if f.endswith(".parquet"))
        os.rename(tmp_path / f"w{k}" / name, folder / f"{k}.parquet")
        os.utime(folder / f"{k}.parquet", (time.time() - 100 + 10 * k,) * 2)
    stream = S.stream_baskets(S.read_events(spark, f"{folder}/*.parquet", 1))
    late = S.store_baskets(stream, str(tmp_path / "table"), str(tmp_path / "state"))
    assert late == 2  # events 5 and 6; event 4's copy is no late row
    got = rows(mine_frequent(spark.read.parquet(str(tmp_path / "table")), 1))
    assert got == {"a": 3, "b": 2, "a|b": 1}  # day 1 and day 5; day 9 is still open
