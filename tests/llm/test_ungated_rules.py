"""The scan against the rules without their keywords."""

import re

from twotier.llm import licenses


def test_scan_equals_ungated_rules(spark):
    names = ["Common Public License", "Python Software Foundation License", "European Union Public Licence", "Server Side Public License", "Business Source License", "Open Database License", "Open Government Licence"]
    names += ["gpl2 license", "GPLv3 license", "gplversion 2", "lgplv3 license", "lgpl2.1 licence", "licensed under agplv3", "agpl version 3", "gnu gplv2.0 license", "cpl license", "uk ogl licence"]
    # Also each alternative of each family's names, so that a family added later is covered.
    for _, _, name in licenses.FAMILIES:
        flat = re.sub(r"\(\?:[^()]*\)\?", "", name).replace(" ?", " ")
        options = [flat]
        while any("(?:" in o for o in options):
            options = [o.replace(m[0], x, 1) for o in options for m in [re.search(r"\(\?:([^()]*)\)", o)] for x in (m[1].split("|") if m else [])]
        names += [x.strip() + " license" for o in options for x in o.split("|")]
    texts = [f"This work is here. {n} and more" for n in names]
    found = {r["doc_id"]: r for r in licenses.scan(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()}
    rules = licenses.rules()
    for doc, text in enumerate(texts):
        words = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", text.lower())
        line = " " + " ".join(words) + " "
        seen = [(line[: m.start()].count(" ") - 1, line[: m.start()].count(" ") + m[0].count(" "), tier, no) for no, (_, _, x, tier, _) in enumerate(rules) for m in re.finditer(f"(?<= )(?:{x})(?= )", line)]
        rank = lambda d: (d[2], d[1] - d[0], -d[3])
        kept = [d for d in seen if not any(e[0] <= d[0] and e[1] >= d[1] and rank(e) > rank(d) for e in seen)]
        assert kept, text
        assert sorted((s["first"], s["stop"], s["priority"], s["rule"]) for s in found[doc]["spans"]) == sorted(kept), text
