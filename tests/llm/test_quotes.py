"""Quotes that answer themselves, re-wrapped passages, attributions without a quote."""
import random

import duckdb
from conftest import rows_of, sql_rows

from starweave.llm import quotations


def test_quotes_look_back_and_survive_wrapping(spark):
    rows = [(1, 0, "> x\nx"), (1, 1, "> later"), (1, 2, "later"), (2, 0, "> x"),
            (3, 0, "One two three\nfour five six\n\nother"), (3, 1, "in between"), (3, 2, "> One two\n> three four five\n> six\nyes"),
            (4, 0, "On Monday she wrote:\nnothing"), (4, 1, "On Monday she wrote:\n> nothing\nok"),
            (5, 0, "q"), (5, 1, "> y\ny"), (6, 0, "y"), (7, 0, "> On Monday she wrote:\n> > z\nfine")]
    got = {(r["conv_id"], r["position"]): r for r in quotations.reply_ordered(spark.createDataFrame([(c, t, "u", x) for c, t, x in rows], "conv_id long, turn long, role string, text string")).collect()}
    assert len(got) == len(rows)
    assert all(r["reply_to"] is None or r["reply_to"] < r["position"] for r in got.values())
    assert [got[1, i]["reply_to"] for i in range(3)] == [None, 0, 1] and got[1, 0]["n_linked"] == got[1, 1]["n_linked"] == 0
    assert got[2, 0]["quotes_conv"] == 1 and got[5, 1]["quotes_conv"] == 6
    assert got[3, 2]["reply_to"] == 0 and (got[3, 2]["n_quoted"], got[3, 2]["n_linked"], got[3, 2]["body"]) == (3, 3, "yes")
    assert got[4, 0]["body"] == "On Monday she wrote:\nnothing" and got[4, 1]["body"] == "ok" and got[4, 1]["reply_to"] == 0
    assert got[7, 0]["n_quoted"] == 1


def random_mail(seed):
    rng = random.Random(seed)
    words = ["alpha", "Beta", "gamma!", "delta", "x", "one two", "three", "", "> deep"]
    rows = []
    for conv in range(12):
        said = []
        for turn in range(rng.randrange(1, 8)):
            lines = []
            for _ in range(rng.randrange(0, 6)):
                kind = rng.random()
                if kind < 0.35 and said:
                    lines += [f"{'>' * rng.randrange(1, 3)} {x}" for x in rng.choice(said).split("\n")[: rng.randrange(1, 3)]]
                elif kind < 0.45:
                    lines.append("On Friday she wrote:")
                elif kind < 0.6:
                    lines.append(f"> {rng.choice(words)}")
                else:
                    lines.append(" ".join(rng.choice(words) for _ in range(rng.randrange(1, 4))))
            said.append("\n".join(lines))
            rows.append((conv, turn, rng.choice("ab"), said[-1]))
    return rows


def test_random_mail_against_sql(spark):
    """The same rules written in another language, over messages that quote themselves, later lines and each other."""
    rows = [r for seed in range(8) for r in ((seed * 100 + c, t, who, x) for c, t, who, x in random_mail(seed))]
    rows += [(900, 0, "u", "> hello\nhello"), (901, 0, "u", "> foo bar"), (901, 1, "u", "foo bar"), (902, 0, "u", "> c\na"), (902, 1, "u", "> a\nb"), (902, 2, "u", "> b\nc"), (903, 0, "u", "long " * 50_000), (903, 1, "u", "> " + "long " * 50_000)]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    con = duckdb.connect()
    con.register("conversations", df.toArrow())
    got = quotations.reply_ordered(df)
    assert rows_of(got) == sql_rows(con, quotations.ORACLE)
    mails = got.collect()
    assert len(mails) == len(rows) and all(r["reply_to"] is None or r["reply_to"] < r["position"] for r in mails)
    assert sum(r["n_linked"] for r in mails) > 100 and any(r["reply_to"] is not None and r["reply_to"] < r["position"] - 1 for r in mails)
