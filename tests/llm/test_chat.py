import hashlib

from progagg.llm import chat

ROWS = [
    (1, 0, "user", "hi <turn:user> \\s \\l </turn>\n"), (1, 1, "user", "again"), (1, 2, "assistant", "a > b"), (1, 3, "assistant", ""), (1, 4, "user", None),
    (2, 0, "assistant", "日本"), (2, None, "system", "first"), (3, 0, None, None), (3, 0, None, None), (None, 5, "a<b", "x"), (4, 0, "assistant", "<<>>\\\\"),
]


def test_round_trip_and_digests(spark):
    rows = spark.createDataFrame(ROWS, "conv_id long, turn long, role string, text string").selectExpr("*", "'x' as turns", "1 as formatted")
    formatted = chat.format_conversations(rows)
    back = {r.conv_id: r for r in chat.read_back(formatted).collect()}
    made = {r.conv_id: r for r in chat.chat_digests(rows).collect()}
    groups = {}
    for c, t, r, x in sorted(ROWS, key=lambda r: (r[0] or 0, r[1] is not None, r[1] or 0, r[2] or "", r[3] or "")):
        groups.setdefault(c, []).append((r or "", x or ""))
    assert set(back) == set(groups)
    for c, turns in groups.items():
        assert [(t.role, t.text) for t in back[c].turns] == turns
        said = "".join(x for r, x in turns if r == "assistant")
        assert back[c].loss_text == said and made[c].loss_chars == len(said)
        assert made[c].n_turns == len(turns)
        assert made[c].turns_sha256 == hashlib.sha256("".join(f"{r}\n{x}\n" for r, x in turns).encode()).hexdigest()
        assert made[c].formatted_chars == len(back[c].formatted)
    assert back[1].formatted.count("<turn:user>") == 2  # adjacent turns of a role are one block
    assert back[1].formatted.count("<more:") == 2


def test_empty_table(spark):
    assert chat.chat_digests(spark.createDataFrame([], "conv_id long, turn long, role string, text string")).count() == 0
