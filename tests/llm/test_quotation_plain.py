"""Quotation links against a plain version: random threads, ties, copies and a very long text."""

import random
import re

from twotier.llm import quotations


def plain(rows):
    """Parent of every message whose quotes are whole single lines, each standing alone."""
    norm = lambda s: re.sub(r"[\W_]+", "", s.lower())
    own, out = {}, {}
    for conv, turn, _, text in rows:
        for line in text.split("\n"):
            if not line.startswith(">") and norm(line):
                own.setdefault(norm(line), set()).add((conv, turn))
    for conv, turn, _, text in rows:
        votes = {}
        for line in {re.sub(r"^[> ]+", "", x) for x in text.split("\n") if x.startswith(">")}:
            at = own.get(norm(line), set())
            near = [t for c, t in at if c == conv and t < turn]
            far = sorted(x for x in at if x[0] != conv)
            to = (conv, max(near)) if near else far[0] if far else None
            if to:
                votes[to] = votes.get(to, 0) + 1
        out[conv, turn, text] = max(votes, key=lambda k: (votes[k], k[1], k[0])) if votes else None
    return out


def test_links_are_those_of_a_plain_version(spark):
    rng = random.Random(11)
    lines = [f"Sentence number {i} that nobody else has written so far" for i in range(60)]
    rows = []
    for conv in range(12):
        said = []
        for turn in range(9):
            text = [lines[rng.randrange(60)] for _ in range(rng.randrange(1, 3))]
            if said and rng.random() < 0.7:
                text = [part for q in rng.sample(said, min(len(said), rng.randrange(1, 3))) for part in ("> " + q, "")] + text
            elif rng.random() < 0.3:
                text = ["> " + lines[rng.randrange(60)], "", *text]
            said += [x for x in text if x and not x.startswith(">")]
            rows.append((conv, turn, "user", "\n\n".join(x for x in text if x)))
    rows += [(3, 4, "user", "Another message of the same turn, without any quote"), (3, 4, "user", "> " + lines[0] + "\n\nand one with"), rows[5], (50, 1, "user", "x" * 300_000 + "\n\n> " + lines[1])]
    table = spark.createDataFrame(rows, "conv_id long, turn int, role string, text string")
    found = quotations.format_conversations(table)
    assert found.count() == len(rows)
    want = plain(rows)
    parts = quotations.passages(table)
    got = {(r["conv_id"], r["turn"], r["message"]): (r["parent_conv"], r["parent_turn"]) for r in quotations.links(parts.where("conv_id is not null")).collect()}
    hashes = {r["text"]: r["m"] for r in table.selectExpr("text", "xxhash64(text) as m").distinct().collect()}
    for (conv, turn, text), to in want.items():
        assert got.get((conv, turn, hashes[text]), (None, None)) == (to or (None, None))
    alone = found.where("conv_id = 3 and turn = 4 and text like 'Another message%'").first()
    assert alone["quotes"] == 0 and alone["parent_turn"] is None


def test_a_long_conversation_is_linked_over_its_blocks(spark, monkeypatch):
    monkeypatch.setattr(quotations, "BLOCK", 4)
    rows = [(1, t, "user", "The line that everybody repeats here" if t in (0, 6) else "> The line that everybody repeats here\n\nanswer") for t in range(20)]
    found = {r["turn"]: r["parent_turn"] for r in quotations.format_conversations(spark.createDataFrame(rows, "conv_id long, turn int, role string, text string")).collect()}
    assert found == {t: None if t in (0, 6) else (0 if t < 6 else 6) for t in range(20)}
