import duckdb
import pandas as pd

from edgemine.llm import chat


def test_common_prefix_and_spans(spark):
    turns = [(1, 0, "user", "hi"), (1, 1, "assistant", "yes"), (1, 2, "user", "ok"), (1, 3, "assistant", "bye"), (2, 0, "user", "hi"), (2, 1, "assistant", "no"), (3, 0, None, None), (None, 0, "user", "x")]
    df = spark.createDataFrame([(*t, "more") for t in turns], "conv_id long, turn int, role string, text string, prompt string")
    pairs = spark.createDataFrame([(10, 1, 2), (11, 1, 1), (12, 3, 99)], "pair_id long, chosen long, rejected long")
    got = {r.pair_id: r for r in chat.preferences(chat.paired(df, pairs)).collect()}
    a = got[10]
    assert (a.n_common, a.prompt) == (1, "<|user|>\nhi<|end|>\n")
    assert a.chosen == "<|assistant|>\nyes<|end|>\n<|user|>\nok<|end|>\n<|assistant|>\nbye<|end|>\n" and a.rejected == "<|assistant|>\nno<|end|>\n"
    cut = [a.chosen[int(x.split(":")[0]) : int(x.split(":")[1])] for x in a.chosen_spans.split(";")]
    assert cut == ["yes<|end|>\n", "bye<|end|>\n"] and a.rejected_spans == "14:24"
    assert got[11].n_common == 4 and got[11].chosen == got[11].rejected == got[11].chosen_spans == ""
    assert got[12].chosen == "<|user|>\n<|end|>\n" and got[12].rejected == ""
    assert chat.preferences(chat.paired(df.limit(0), pairs)).count() == 0


def test_against_sql(spark):
    rows = [(c, t, ("user", "assistant")[t % 2], f"text {c % 3} <| {t}" + "x" * (c == 4) * 50000) for c in range(12) for t in range(c % 5 + 1)]
    rows += [rows[3], (20, 0, None, None)]
    conversations = pd.DataFrame(rows, columns=["conv_id", "turn", "role", "text"])  # noqa: F841
    theirs = duckdb.sql(chat.SQL).df().sort_values("pair_id").reset_index(drop=True)
    mine = chat.preferences(chat.branches(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string"))).toPandas().sort_values("pair_id").reset_index(drop=True)
    assert (mine[sorted(mine)] == theirs[sorted(mine)]).all().all()
