from pairbits.llm import chat

ROWS = [
    (1, 0, "system", "Be kind."), (1, 1, "user", "Hi"), (1, 2, "assistant", "Hello é"), (1, 3, "bob", None), (1, 3, "bob", None), (2, 0, "system", "only"), (None, 0, "user", "x"), (None, None, None, "no turn"), (3, 1, "a", "<|im_end|>"),
]


def brute(rows):
    out = {}
    for conv in {r[0] for r in rows}:
        own = sorted((r for r in rows if r[0] == conv), key=lambda r: (r[1] is not None, r[1] or 0, r[2] or "unknown", r[3] or ""))
        speakers = {r[2] or "unknown" for r in own} - {"system"} or {None}
        for p in speakers:
            text, mask = "", []
            for _, _, role, said in own:
                role, said = role or "unknown", said or ""
                text += "<|im_start|>" + ("system" if role == "system" else "assistant" if role == p else f"user name={role}") + "\n"
                if role == p:
                    mask.append((len(text), len(text) + len(said) + 10))
                text += said + "<|im_end|>\n"
            out[conv, p] = (len(own), text, mask)
    return out


def test_rotation(spark):
    df = spark.createDataFrame([(*r, "extra") for r in ROWS], "conv_id long, turn long, role string, text string, piece string").repartition(3)
    got = {(r["conv_id"], r["perspective"]): (r["n_messages"], r["rendered"], [tuple(x) for x in r["mask"]]) for r in chat.rotate(df).collect()}
    assert got == brute(ROWS)
    _, text, mask = got[1, "assistant"]
    assert [text[a:b] for a, b in mask] == ["Hello é<|im_end|>"]
    assert chat.rotate(df.limit(0)).count() == 0


def test_no_python_in_plan(spark):
    df = spark.createDataFrame(ROWS, "conv_id long, turn long, role string, text string")
    plan = chat.rotate(df)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan
