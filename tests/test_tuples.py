"""Effective preferences over tuples: as many votes as signatures need, and every pair of tuples in the result."""

from itertools import combinations

from prefrank import prefs

ATTRS = ("a", "b")
STATEMENTS = [("a=1", "b=x", "b=y", 2.0), ("a=1", "b=y", "b=x", 1.0), ("b=x", "a=1", "b=x", 1.0), ("a=2", "b=y", "b=x", 1.0)]


def direct(rows):
    """Pair by pair, statement by statement; a null is no item."""
    held = {t: {f"a={a}" if a else None, f"b={b}" if b else None} for t, a, b in rows}
    out = {}
    for context, better, worse, weight in STATEMENTS:
        for u, v in combinations(sorted(t for t in held if context in held[t]), 2):
            fwd, back = (weight * (better in held[x] and worse in held[y]) for x, y in ((u, v), (v, u)))
            if fwd + back:
                old = out.get((context, u, v), (0.0, 0.0))
                out[context, u, v] = old[0] + fwd, old[1] + back
    return out


def test_tuples_get_the_votes_of_all_pairs(spark, monkeypatch):
    # a value in every third tuple runs against the order of tid, so both directions of a pair occur; some values are null
    rows = [(t, "1" if t % 5 else "2", ("y", "x", None)[t % 3]) for t in range(40)] + [(t, None, "x") for t in range(40, 44)]
    stated = spark.createDataFrame(STATEMENTS, "class_id string, better string, worse string, weight double")
    voters = []
    plain = prefs.effective_preference
    monkeypatch.setattr(prefs, "effective_preference", lambda m: voters.append(m.select("sig_id").distinct().count()) or plain(m))
    got = prefs.effective_preference_tuples(spark.createDataFrame(rows, "tid long, a string, b string"), stated, ATTRS).collect()
    assert len(got) == len({(r["class_id"], r["src"], r["dst"]) for r in got})
    want = direct(rows)
    assert {(r["class_id"], r["src"], r["dst"]): (r["fwd"], r["back"]) for r in got} == want
    assert all(r["eff"] == r["fwd"] / (r["fwd"] + r["back"]) and r["tied"] == (r["fwd"] == r["back"]) for r in got)
    assert voters and voters[0] <= len({(a, b) for _, a, b in rows})  # not one voter a tuple
