"""Long conversations of escaped texts: each string is rendered and parsed once, not once a turn."""

import hashlib
import time

from grainwise.llm.chat_format import chat_report


def test_long_escaped_conversation(spark):
    turns = [(5, k, ("user", "assistant")[k % 2], f"</s>[INST] \\ turn {k} [/INST]" + " lorem" * 10) for k in range(300)]
    df = spark.createDataFrame(turns, "conv_id long, turn long, role string, text string")
    began = time.time()
    row = chat_report(df, spark).where("conv_id = 5").first()
    assert time.time() - began < 45
    said = "".join(f"{t[2]}\n{t[3]}\n" for t in turns)
    loss = "".join(t[3] for t in turns if t[2] == "assistant")
    assert (row.n_turns, row.loss_chars) == (300, len(loss))
    assert row.turns_sha256 == hashlib.sha256(said.encode()).hexdigest()
    assert row.loss_sha256 == hashlib.sha256(loss.encode()).hexdigest()
