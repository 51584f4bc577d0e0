"""The pipeline's stages against brute force by row, and on edge cases."""

import json

import corpus_pipeline as P
from chordline.llm import chat_format

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, extra string"


def docs(spark, rows):
    return spark.createDataFrame([(i, t, lang, "s", len(t or ""), "x") for i, t, lang in rows], SCHEMA)


def sets(text):
    w = text.lower().split()
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} or ({tuple(w)} if w else set())


def brute(rows):
    """Rows that stay, by comparing all texts."""
    group = list(range(len(rows)))
    for i in range(len(rows)):
        for j in range(i):
            a, b = sets(rows[i][1] or ""), sets(rows[j][1] or "")
            if a and 100 * len(a & b) >= 80 * len(a | b):
                old, new = group[i], group[j]
                group = [new if g == old else g for g in group]
    best = {}
    for i, r in enumerate(rows):
        if not sets(r[1] or ""):
            best["none", i] = r
        elif group[i] not in best or (r[0] is None, r[0] or 0) < (best[group[i]][0] is None, best[group[i]][0] or 0):
            best[group[i]] = r
    return sorted(((r[0], r[1]) for r in best.values()), key=str)


def test_groups_lose_rows_not_ids(spark):
    a, u = " ".join(f"a{i}" for i in range(60)), " ".join(f"u{i}" for i in range(40))
    near = a + " more"
    rows = [(3, a, "en"), (3, a, "en"), (7, u, "en"), (7, a, "en"), (None, a, "en"), (9, near, "en"), (None, "lone words here", None), (5, None, None), (5, "", None), (1, "x", "de")]
    got = P.keep_one_of_each_group(spark, docs(spark, rows), "")
    assert got.columns == list(P.COLUMNS)
    assert sorted(((r["doc_id"], r["text"]) for r in got.collect()), key=str) == brute(rows)


def test_copies_of_null_ids_and_other_columns(spark):
    t = " ".join(f"w{i}" for i in range(30))
    rows = spark.createDataFrame([(None, t, "en", "s", 1), (None, t, "en", "s", 1), (None, t, "de", None, None)], SCHEMA.rsplit(",", 1)[0])
    assert P.keep_one_of_each_group(spark, rows, "").count() == 1


def test_empty_table(spark, sf):
    none = spark.createDataFrame([], SCHEMA)
    for _, stage in P.STAGES:
        assert stage(spark, none, sf).count() == 0


def test_whole_pipeline_of_few_rows(spark, tmp_path):
    """Every stage's decision by hand: no letter goes, a copy goes, each kept token is packed once."""
    good = [" ".join(f"{w}{i}" for w in ("house", "garden", "river")) + f" the {i} end" for i in range(12)]
    rows = [(i, t, "en") for i, t in enumerate(good)] + [(50, good[0] + " ", "en"), (51, "12 34 !!", "en"), (52, None, "en")]
    docs(spark, rows).write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    got = P.run(spark, str(tmp_path)).collect()
    assert sorted(r["doc_id"] for r in got) == list(range(12))
    assert {r["doc_id"]: r["n_tokens"] for r in got} == {i: len(t.split()) + 1 for i, t in enumerate(good)}


def brute_message(role, text):
    """The canonical JSON of one message by the json module's own round trip."""
    try:
        value = json.loads(text)
        json.dumps(value, ensure_ascii=False, allow_nan=False).encode()
    except (ValueError, TypeError):
        value = None
    kind = isinstance(value, dict) and ((role == "assistant" and isinstance(value.get("tool_calls"), list)) or (role == "tool" and isinstance(value.get("tool_call_id"), str)))
    return json.dumps({**value, "role": role} if kind else {"role": role, "content": text or ""}, sort_keys=True, separators=(",", ":"), ensure_ascii=False)


def test_odd_messages_do_not_crash(spark):
    calls = lambda c: json.dumps({"tool_calls": [c]})
    texts = [
        ("assistant", '{"tool_calls":[{"id":"a","name":"search","arguments":{"query":1e999}}]}'),
        ("assistant", calls({"id": "b", "name": ["x"], "arguments": {}})),
        ("assistant", calls({"id": "c", "name": {"x": 1}, "arguments": {"q": 1}})),
        ("assistant", '{"tool_calls":[{"id":"d","name":"fetch","arguments":{"url":"\\ud800"}}]}'),
        ("tool", '{"tool_call_id":"b","content":1,"role":"system"}'),
        ("tool", '{"tool_call_id":NaN}'),
        ("assistant", "{" * 3000),
        ("tool", '{"tool_call_id":"z","content":' + "[" * 5000 + "]" * 5000 + "}"),
        (None, None),
        ("user", "long " * 200_000),
    ]
    rows = [(1 if i % 3 else None, i, r, t, "x") for i, (r, t) in enumerate(texts)]
    df = spark.createDataFrame([*rows, rows[0]], "conv_id long, turn long, role string, text string, json string")
    got = chat_format.format_chat(df).collect()
    assert len(got) == len(rows) + 1
    for r in got:
        role, text = texts[r["turn"]]
        if r["turn"] != 7:
            assert r["json"] == brute_message(role, text)
    assert chat_format.format_chat(df.where("false")).count() == 0


def test_links_equal_brute_force(spark):
    """Random conversations: link, depth and turn of every result against a loop over one conversation at a time."""
    import random

    rng = random.Random(6)
    rows = []
    for conv in range(12):
        ids = [f"c{i}" for i in range(rng.randint(1, 7))]
        turn = 0
        for i in ids:
            need = rng.choice([None, *ids])
            rows.append((conv, turn, "assistant", json.dumps({"tool_calls": [{"id": i, "name": "fetch", "arguments": {"url": {"$result": need} if need else "u"}}]})))
            turn += 1
        for i in rng.sample([*ids, "lost"], rng.randint(1, len(ids) + 1)):
            rows.append((conv, turn, "tool", json.dumps({"tool_call_id": i, "content": 1})))
            turn += 1
    got = {(r["conv_id"], r["turn"]): r for r in chat_format.format_chat(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")).collect()}
    for conv in range(12):
        made = {json.loads(t)["tool_calls"][0]["id"]: (n, json.loads(t)["tool_calls"][0]["arguments"]["url"]) for c, n, role, t in rows if c == conv and role == "assistant"}

        def depth(i, seen=(), made=made):
            need = made[i][1]["$result"] if isinstance(made[i][1], dict) else None
            if need is None:
                return 0
            if need in seen or need == i:
                return -1
            below = depth(need, (*seen, i))
            return -1 if below < 0 else below + 1

        for c, n, role, t in rows:
            if c == conv and role == "tool":
                i = json.loads(t)["tool_call_id"]
                r = got[conv, n]
                if i in made:
                    assert (r["link"], r["order_turn"], r["order_depth"]) == ("linked", made[i][0], depth(i) + 1)
                else:
                    assert (r["link"], r["order_turn"], r["order_depth"]) == ("orphan", n, 0)
