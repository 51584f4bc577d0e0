"""range_frame: running sums give every frame, also of ties, missing times, values and types."""

from datetime import datetime, timedelta

from chordline.operators.relational import range_frame


def test_frames_equal_brute_force(spark):
    start, day = datetime(2024, 1, 1), timedelta(days=1)
    times = [start + timedelta(minutes=37 * (i // 3) * (1 + i % 2)) for i in range(240)] + [start + day, start + day + timedelta(microseconds=1), None, None]
    events = [(i, t, ("a", "b", None)[i % 3], None if i % 7 == 0 else i / 4) for i, t in enumerate(times)]
    df = spark.createDataFrame(events, "event_id long, ts timestamp_ntz, event_type string, value double")
    got = range_frame(df)
    cents = lambda v: int(v * 100)
    want = []
    for i, t, kind, _ in events:
        frame = [v for _, u, k, v in events if k == kind and (u is None if t is None else u is not None and t - day <= u <= t)]
        held = [cents(v) for v in frame if v is not None]
        want.append((i, len(frame), sum(held) if held else None))
    assert sorted(map(tuple, got.collect())) == want
    # as before: each frame of a day was summed anew
    assert "-86400000000" not in got._jdf.queryExecution().executedPlan().toString()
