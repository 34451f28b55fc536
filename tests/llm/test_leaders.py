"""Pairs with a key's leader are tested once: later rounds get no leader, and nothing of keys of two nodes."""

import random

from twotier.llm import near_dups


def test_later_rounds_get_no_leader(spark, monkeypatch):
    rnd = random.Random(5)
    docs, sets = [], {}
    for g in range(30):
        words = [f"w{rnd.randrange(5000)}" for _ in range(120)]
        for copy in range(2 if g % 2 else 6):
            changed = list(words)
            for _ in range(copy):
                changed[rnd.randrange(120)] = f"x{rnd.randrange(5000)}"
            docs.append((len(docs), " ".join(changed)))
            sets[docs[-1][0]] = {tuple(changed[i : i + 5]) for i in range(116)}
    seen = []
    plain = near_dups.pairs_between
    monkeypatch.setattr(near_dups, "pairs_between", lambda index, *a: seen.append((index.where("node = leader").count(), index.count())) or plain(index, *a))
    found = {r["doc_id"]: r["component_id"] for r in near_dups.near_duplicates(spark.createDataFrame(docs, "doc_id long, text string")).collect()}
    comp = {d: d for d in sets}
    for _ in range(len(sets)):
        now = {a: min(comp[b] for b in sets if 100 * len(sets[a] & sets[b]) >= 75 * len(sets[a] | sets[b])) for a in sets}
        if now == comp:
            break
        comp = now
    assert found == comp
    assert len(seen) == near_dups.ROUNDS + 1 and all(leaders == 0 and rows for leaders, rows in seen)
