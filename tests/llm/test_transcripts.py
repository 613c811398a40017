"""The chat query finds the turns itself."""

from waypoint.llm import chat


def test_op2_query_splits_a_turn_that_holds_a_transcript(spark, tmp_path):
    rows = [(1, 0, "user", "User: hello there?\nAssistant: I am fine.\nUser: bye"), (2, 0, "user", "Human: what is it?"), (2, 1, "assistant", "AI: it is this.\nAnd that."), (None, None, None, None)]
    spark.createDataFrame(rows, "conv_id long, turn int, role string, text string").write.parquet(f"{tmp_path}/conversations.parquet")
    got = {r["conv_id"]: r for r in chat.op2_chat_roles(spark, str(tmp_path)).collect()}
    assert got[1]["roles"] == "user,assistant,user" and (got[1]["n_turns"], got[1]["n_found"]) == (1, 3)
    assert got[2]["roles"] == "user,assistant" and (got[2]["bounds"], got[2]["agreed"]) == (2, 2)
    assert got.keys() == {1, 2, None}
