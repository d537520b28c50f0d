import duckdb
import pytest

from cohortfrag.llm import preference as p


def sql(folder_or_rows):
    con = duckdb.connect()
    if isinstance(folder_or_rows, str):
        con.execute(f"CREATE VIEW conversations AS SELECT * FROM '{folder_or_rows}/conversations.parquet'")
    else:
        con.execute("CREATE TABLE conversations (conv_id BIGINT, turn BIGINT, role VARCHAR, text VARCHAR)")
        con.executemany("INSERT INTO conversations VALUES (?, ?, ?, ?)", folder_or_rows)
    return sorted(con.sql(p.OP2_SQL).fetchall(), key=str)

ROWS = [
    (1, 0, "user", "Hi"), (1, 1, "assistant", "Hello"), (1, 2, "user", "Sum?"), (1, 3, "assistant", "Four"),
    (2, 0, "user", "Hi"), (2, 1, "assistant", "Hello"), (2, 2, "user", "Sum?"), (2, 3, "assistant", "Five é<|im_end|>"),
    (3, 0, "user", "Hi"), (3, 1, "assistant", "Hello"), (4, 0, "user", "Hi"), (4, 0, "user", "Hi"), (4, 1, "assistant", "Hello"), (4, 2, "user", "Sum?"), (4, 3, "assistant", "Four"),
    (5, 0, "system", None), (5, 1, None, "x"), (6, None, "user", "q"), (6, 1, "assistant", "a"), (6, 1, "assistant", "b"), (None, 0, "user", "Hi"), (None, 1, "assistant", "No"),
    (7, 0, "user", "long"), (7, 1, "assistant", "y " * 50000), (8, 0, "assistant", ""),
]


def test_by_hand_and_sql(spark):
    df = spark.createDataFrame([(*r, 1) for r in ROWS], "conv_id long, turn long, role string, text string, prompt int")
    got = p.format_pairs(p.pair_by_first_turn(p.gather(df)), keep=("chosen_id", "rejected_id"))
    rows = {r.rejected_id: r for r in got.collect()}
    two = rows[2]
    assert two.chosen_id == 1 and two.prompt_turns == 3 and two.prompt.endswith("Sum?<|im_end|>\n") and two.prompt.count("Hello") == 1
    assert two.chosen_completion == "<|im_start|>assistant\nFour<|im_end|>\n" and two.rejected_completion == "<|im_start|>assistant\nFive é<| im_end|><|im_end|>\n"
    a, b = map(int, two.chosen_mask.split(":"))
    assert two.chosen_completion[a:b] == "Four<|im_end|>"
    assert rows[1].chosen_id == 1 and rows[1].rejected_completion == "<|im_start|>assistant\nFo<|im_end|>\n"
    assert rows[3].rejected_completion == "" and rows[3].prompt_turns == 2 and rows[4].prompt_turns == 4 and rows[4].chosen_completion == ""
    assert rows[None].chosen_id == 1 and rows[5].prompt_turns == 1 and len(rows) == 9
    assert sorted(map(tuple, rows.values()), key=str) == sql(ROWS)
    empty = df.limit(0)
    assert p.format_pairs(p.pair_by_first_turn(p.gather(empty))).count() == 0


def test_query_same_as_sql(spark):
    d = "/root/testdata/sf0.01"
    got = sorted(map(tuple, p.op2_preference_pairs(spark, d).collect()), key=str)
    assert got == sql(d) and len(got) > 50


@pytest.mark.parametrize("parts", [1, 3, 1000])
def test_a_shared_first_turn(spark, monkeypatch, parts):
    """A system prompt that all share, in any number of parts, gives the rows of the SQL form."""
    monkeypatch.setattr(p, "PARTS", parts)
    rows = [(i, k, "system" if k == 0 else "user", "be kind" if k == 0 else f"say {i % 9} {k}") for i in range(80) for k in range(3)] + ROWS[4:]

    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    got = p.format_pairs(p.pair_by_first_turn(p.gather(df)), keep=("chosen_id", "rejected_id"))
    assert sorted(map(tuple, got.collect()), key=str) == sql(rows)
