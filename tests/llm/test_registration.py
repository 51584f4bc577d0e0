"""What the entry module offers for the corpus operators."""

import __spark_entry__ as entry


def test_every_operator_has_one_query_and_twins_are_text():
    names = [n for n in entry.queries() if n.startswith("op")]
    assert sorted(int(n[2:].split("_")[0]) for n in names) == list(range(1, 11)) and "pipeline" in entry.queries()
    assert all(isinstance(v, str) for v in entry.oracle_sql().values())
    assert set(entry.oracle_sql()) <= set(entry.queries())
