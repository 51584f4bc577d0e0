"""op7: depth has no limit."""

import json

from chordline.llm import chat_format


def test_a_chain_of_54_calls_is_no_circle(spark):
    calls = [{"id": f"c{i}", "name": "fetch", "arguments": {"url": {"$result": f"c{i - 1}"} if i else "u"}} for i in range(54)]
    rows = [(1, 0, "assistant", json.dumps({"tool_calls": calls})), *((1, 1 + i, "tool", json.dumps({"tool_call_id": f"c{i}", "content": i})) for i in range(54))]
    got = {r["turn"]: r for r in chat_format.format_chat(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").coalesce(1)).collect()}
    assert [got[1 + i]["order_depth"] for i in range(54)] == list(range(1, 55))
