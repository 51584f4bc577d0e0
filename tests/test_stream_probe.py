"""stream_probe: one row for each chunk and bucket stands for all pairs that meet there."""

from chordline.operators import index as I
from chordline.operators import registry
from chordline.params import SMALL
from chordline.sources import series as S
from chordline.streaming import chunks as C


def test_buckets_stand_for_all_pairs(spark, sf):
    got = {(r["series_id"], r["chunk_no"], r["table_id"]): (r["bucket"], r["near"]) for r in registry.queries()["stream_probe"](spark, sf).collect()}
    local = I.build_local(S.gather(S.walk_by_event(spark, sf)), SMALL, 4)
    chunks = registry.queries()["stream_chunks"](spark, sf)
    pairs = C.probe(chunks, local, SMALL).groupBy("series_id", "chunk_no", "table_id").count().collect()
    assert {k: near for k, (_, near) in got.items()} == {(r["series_id"], r["chunk_no"], r["table_id"]): r["count"] for r in pairs} and got
    held = {(r["series_id"], r["chunk_no"], r["table_id"]): r["bucket"] for r in local.collect()}
    assert all(held[k] == bucket for k, (bucket, _) in got.items())
