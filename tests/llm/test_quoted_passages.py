"""Quotes that are short, wrapped anew, or held by the own conversation only later."""

from twotier.llm import quotations


def formatted(spark, rows):
    table = spark.createDataFrame(rows, "conv_id long, turn int, role string, text string")
    return {(r["conv_id"], r["turn"]): r for r in quotations.format_conversations(table).collect()}


def parent(row):
    return row["parent_conv"], row["parent_turn"]


def test_passages(spark):
    long = "The first half of a paragraph that a program wraps and the second half of it."
    rows = [(1, 0, "a", "Yes"), (1, 1, "b", "今天去公园"), (1, 2, "c", long), (1, 3, "a", "> Yes\nshort"), (1, 4, "a", "> 今天去公园\nanswer"), (1, 5, "b", "> The first half of a paragraph\n> that a program wraps\n> and the second half of it.\nwrapped"), (1, 6, "c", "> 今天\n> 去公园\n>\n> no such line anywhere\nbroken")]
    rows += [(2, 0, "a", "> A line that two conversations hold.\nasks"), (2, 1, "b", "A line that two conversations hold."), (3, 4, "a", "A line that two conversations hold."), (4, 0, "a", "> Yes\nno link from afar"), (4, 1, "b", "> " + long + "\nfar")]
    rows += [(5, 0, "a", "Own lines of a paragraph\nthat were written by hand.\nOn Monday X wrote:\n> something"), (5, 1, "b", "> Own lines of a paragraph that\n> were written by hand.\nre-wrapped")]
    rows += [(6, 0, "a", "Something long enough to identify"), (6, 1, "b", "ok"), (6, 2, "a", "> ok\n> Something long enough to identify\nboth")]
    found = formatted(spark, rows)
    assert [parent(found[1, t]) for t in (3, 4, 5)] == [(1, 0), (1, 1), (1, 2)]
    assert found[1, 5]["quotes"] == found[1, 5]["found"] == 3
    assert found[1, 3]["thread"] == 0 and found[1, 3]["position"] == 1
    assert (found[1, 6]["quotes"], found[1, 6]["found"]) == (3, 0)  # too short to be led by a run
    assert parent(found[2, 0]) == (3, 4)
    assert parent(found[4, 0]) == (None, None) and found[4, 0]["quotes"] == 1
    assert parent(found[4, 1]) == (1, 2)
    assert parent(found[5, 1]) == (5, 0) and found[5, 1]["found"] == 2
    assert parent(found[6, 2]) == (6, 0)
