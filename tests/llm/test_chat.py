import json

from arrivalcast.llm import chat


def test_links_order_and_validation(spark):
    call = lambda i, name, args: {"id": i, "name": name, "arguments": args}
    rows = [
        (1, 0, "user", "é hi"),
        (1, 1, "tool", json.dumps({"tool_call_id": "b", "content": {"z": 1, "a": [1.5, None]}})),
        (1, 2, "assistant", json.dumps({"content": None, "tool_calls": [call("a", "search", {"query": "x"}), call("b", "search", '{"limit": 1.5, "query": "y"}'), call("c", "other", {})]})),
        (1, 3, "tool", json.dumps({"tool_call_id": "a", "content": "ok"})),
        (1, 4, "tool", json.dumps({"tool_call_id": "zz", "content": "lost"})),
        (2, 0, "assistant", json.dumps({"tool_calls": [{"id": 3}, call("a", "calculate", {"expression": "1", "more": 2})]})),
        (2, 1, "assistant", "{not json"),
        (2, 1, "assistant", "{not json"),
        (None, None, None, None),
        (None, 1, "tool", json.dumps({"tool_call_id": "a"})),
        (3, 0, "assistant", '{"tool_calls": NaN}'),
        (3, 1, "user", "w " * 100_000),
        (3, 2, "assistant", '{"tool_calls": [], "content": "\\ud800"}'),
    ]
    got = chat.format_turns(spark.createDataFrame([(*r, "x") for r in rows], "conv_id long, turn long, role string, text string, message string")).collect()
    assert len(got) == len(rows)
    one = sorted((r for r in got if r.conv_id == 1), key=lambda r: (r.major, r.minor, r.turn))
    assert [r.turn for r in one] == [0, 2, 1, 3, 4] and [r.call_turn for r in one] == [None, None, 2, 2, None]
    asked = one[1]
    assert (asked.n_calls, asked.n_invalid, asked.n_open) == (3, 1, 1)
    assert asked.message == '{"content":null,"role":"assistant","tool_calls":[{"arguments":{"query":"x"},"id":"a","name":"search"},{"arguments":{"limit":1.5,"query":"y"},"id":"b","name":"search"},{"arguments":{},"id":"c","name":"other"}]}'
    assert one[2].message == '{"content":{"a":[1.5,null],"z":1},"role":"tool","tool_call_id":"b"}'
    assert one[0].message == '{"content":"é hi","role":"user"}'
    two = [r for r in got if r.conv_id == 2 and r.turn == 0][0]
    assert (two.n_calls, two.n_invalid, two.n_open) == (2, 2, 2)
    assert [r.message for r in got if r.conv_id == 2 and r.turn == 1] == ['{"content":"{not json","role":"assistant"}'] * 2
    assert {r.message for r in got if r.conv_id is None} == {'{"content":null,"role":null}', '{"content":null,"role":"tool","tool_call_id":"a"}'}


def test_schema_subset():
    s = {"type": "object", "properties": {"n": {"type": "number"}, "k": {"enum": ["a", 1]}, "l": {"type": "array", "items": {"type": "boolean"}}}, "required": ["n"]}
    assert chat.valid({"n": 1, "k": "a", "l": [True], "free": 0}, s)
    for bad in ({}, {"n": True}, {"n": "1"}, {"n": 1, "k": "b"}, {"n": 1, "l": [0]}, [], None):
        assert not chat.valid(bad, s)


def test_empty(spark):
    assert chat.format_turns(spark.createDataFrame([], "conv_id long, turn long, role string, text string")).count() == 0


def plain_links(rows):
    """(conv, turn) -> (n_open of its distinct rows together, call turns), by walking the turns in order."""
    import collections

    distinct = sorted({r for r in rows if r[0] is not None}, key=lambda r: (r[1], r[2]))
    calls, results = collections.defaultdict(list), collections.defaultdict(list)
    for c, t, kind, ids in distinct:
        for i in ids:
            (calls if kind == "call" else results)[c, i].append((c, t))
    waiting, found = collections.Counter(), collections.defaultdict(set)
    for key, asked in calls.items():
        told = results.get(key, [])
        for k, (c, t) in enumerate(asked):
            waiting[c, t] += k >= len(told)
        for (c, t), a in zip(told, asked):
            found[c, t].add(a[1])
    return waiting, found


def test_ids_used_again_link_number_by_number(spark):
    import random

    rng = random.Random(3)
    rows = []
    for c in range(12):
        for t in range(40):
            if rng.random() < 0.6:
                kind = rng.choice(["call", "result"])
                rows.append((c, t, kind, tuple(rng.choice("abc") for _ in range(rng.choice([1, 2]) if kind == "call" else 1))))
    rows += [(20, t, "call", ("x",)) for t in range(0, 1200, 2)] + [(20, t, "result", ("x",)) for t in range(1, 1100, 2)]
    rows += rows[::7]
    text = lambda kind, ids: json.dumps({"tool_calls": [{"id": i, "name": "search", "arguments": {"query": "q"}} for i in ids]} if kind == "call" else {"tool_call_id": ids[0], "content": "r"})
    df = spark.createDataFrame([(c, t, "assistant" if k == "call" else "tool", text(k, ids)) for c, t, k, ids in rows], "conv_id long, turn long, role string, text string")
    got = chat.format_turns(df).collect()
    assert len(got) == len(rows)
    waiting, found = plain_links(rows)
    for r in got:
        if r.n_calls:
            assert r.n_open == waiting[r.conv_id, r.turn] and r.n_open <= r.n_calls
        else:
            want = found.get((r.conv_id, r.turn), {None})
            assert {r.call_turn} == want
            assert (r.major, r.minor) == ((r.turn, 0) if want == {None} else (min(want), 1))


def test_repeated_call_rows_count_once(spark):
    call = json.dumps({"tool_calls": [{"id": "a", "name": "search", "arguments": {"query": "x"}}]})
    rows = [(1, 0, "assistant", call)] * 2 + [(1, 1, "tool", '{"tool_call_id": "a"}')]
    got = chat.format_turns(spark.createDataFrame([*rows, (2, 0, "assistant", call), (2, 0, "assistant", call)], "conv_id long, turn long, role string, text string")).collect()
    assert sorted((r.conv_id, r.n_calls, r.n_open) for r in got if r.role == "assistant") == [(1, 1, 0)] * 2 + [(2, 1, 1)] * 2


def test_chained_calls_are_in_topological_order(spark):
    """A result that calls on itself stands behind its caller, its own results behind it; a cycle keeps its turns."""
    turn = lambda asks, answers: json.dumps({**({"tool_calls": [{"id": i, "name": "search", "arguments": {"query": "x"}} for i in asks]} if asks else {}), **({"tool_call_id": answers} if answers else {})})
    rows = [(1, 9, "assistant", turn(["a"], None)), (1, 5, "tool", turn(["b"], "a")), (1, 3, "tool", turn(["c"], "b")), (1, 1, "tool", turn(["d"], "c")), (1, 0, "tool", turn([], "d")), (1, 10, "user", "then")]
    rows += [(2, 0, "tool", turn(["p"], "q")), (2, 1, "tool", turn(["q"], "p")), (2, 2, "tool", turn([], "zz"))]
    got = chat.format_turns(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")).collect()
    one = sorted((r for r in got if r.conv_id == 1), key=lambda r: (r.major, r.minor, r.turn))
    assert [r.turn for r in one] == [9, 5, 3, 1, 0, 10] and [r.minor for r in one] == [0, 1, 2, 3, 4, 0]
    assert sorted((r.turn, r.major, r.minor) for r in got if r.conv_id == 2) == [(0, 0, 0), (1, 1, 0), (2, 2, 0)]
