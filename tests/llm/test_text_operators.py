"""Operators on one document at a time: PII, language, quality, chat."""

import re
import unicodedata

import pytest
from pyspark.sql import functions as F

from prefrank.llm import chat, language_id, pii, quality
from prefrank.llm.common import table

SF = "/root/testdata/sf0.01"
PLAIN = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}


def plain_spans(text):
    digits = lambda s: re.sub("[^0-9]", "", s)
    ok = {"email": lambda s: True, "ip": lambda s: all(int(p) <= 255 for p in s.split(".")), "card": lambda s: 13 <= len(digits(s)) <= 19 and pii.luhn(digits(s)), "phone": lambda s: 9 <= len(digits(s)) <= 15}
    return {k: [m.span() for m in re.finditer(p, text) if ok[k](m[0])] for k, p in PLAIN.items()}


@pytest.mark.parametrize("text", ["a@b.c@d.e a@b..c x@y.z-", "@@a@b.co", "1.2.3.4.5.6.7.8 999.1.1.1 01.002.3.255", "4111 1111 1111 1111-4111111111111111 0000000000000", "+1 (907) 555-1190 ++1.2 +123456789012345678", "a" * 5000 + "@b.co", ""])
def test_base_spans_are_the_plain_matches(text):
    assert pii.base_spans(text) == plain_spans(text)


def test_base_spans_on_all_documents(spark):
    for r in table(spark, SF, "documents", "text").collect():
        assert pii.base_spans(r["text"]) == plain_spans(r["text"])


@pytest.mark.parametrize(
    ("text", "kind", "found"),
    [
        ("to jo.doe (at) mail (dot) com now", "email", "jo.doe (at) mail (dot) com"),
        ("to jo [at] mail5.example [dot] com", "email", "jo [at] mail5.example [dot] com"),
        ("to jo at mail dot example dot com.", "email", "jo at mail dot example dot com"),
        ("to jo_at_mail_dot_com", "email", "jo_at_mail_dot_com"),
        ("x jо@ехample.org y", "email", "jо@ехample.org"),
        ("x jane＠mail．org y", "email", "jane＠mail．org"),
        ("x jane&#64;mail&#46;org y", "email", "jane&#64;mail&#46;org"),
        ("é jane @ mail . com y", "email", "jane @ mail . com"),
        ("plus one nine zero seven five five five one two three four!", "phone", "plus one nine zero seven five five five one two three four"),
        ("ip one nine two dot one six eight dot zero dot one.", "ip", "one nine two dot one six eight dot zero dot one"),
        ("on 10[.]0[.]0[.]1 there", "ip", "10[.]0[.]0[.]1"),
        ("card four one one one one one one one one one one one one one one one", "card", "four one one one one one one one one one one one one one one one"),
        ("card ４１１１ １１１１ １１１１ １１１１.", "card", "４１１１ １１１１ １１１１ １１１１"),
    ],
)
def test_disguises_map_back_to_the_source(text, kind, found):
    base, added = pii.find_pii(text)
    assert not any(base.values())
    assert [text[a:b] for a, b in added[kind]] == [found]


@pytest.mark.parametrize(
    ("text", "kind", "found"),
    [
        ("write to john_at_example.com now", "email", "john_at_example.com"),
        ("write to john-at-example.com now", "email", "john-at-example.com"),
        ("write to john*at*example.com now", "email", "john*at*example.com"),
        ("write to bob@example .com now", "email", "bob@example .com"),
        ("write to bob@example. com now", "email", "bob@example. com"),
        ("write to bob @example.com now", "email", "bob @example.com"),
        ("write to bob [at] example.com now", "email", "bob [at] example.com"),
        ("write to bob at example.com now", "email", "bob at example.com"),
        ("write to bob@example dot com now", "email", "bob@example dot com"),
        ("write to bob@example_dot_com now", "email", "bob@example_dot_com"),
        ("write to bob%40example.com now", "email", "bob%40example.com"),
        ("call plus four dash nine dash one dash seven dash five dash two dash three dash six dash eight now", "phone", "plus four dash nine dash one dash seven dash five dash two dash three dash six dash eight"),
        ("call plus one 5 five 5 five 2 three 4 six 7 now", "phone", "plus one 5 five 5 five 2 three 4 six 7"),
    ],
)
def test_each_disguise_alone_in_ascii_is_found(text, kind, found):
    assert text.isascii()
    base, added = pii.find_pii(text)
    assert not any(base.values())
    assert [text[a:b] for a, b in added[kind]] == [found]


def test_clean_text_stays_clean():
    for text in ["Visit us at example.com today", "We met at amazon.com in May", "he looked at news.me and left", "read it at bbc.co.uk", "We met at noon. Then the dot appeared at one place.", "one two three", "Öffnen Sie bitte – „danke“ · ok", "look at that dot there", unicodedata.normalize("NFD", "élève à l'école")]:
        assert not any(pii.find_pii(text)[1].values())


def test_pii_edges(awkward, nothing):
    rows = pii.detect(awkward).collect()
    assert len(rows) == awkward.count() and sum(r["n_email"] for r in rows) == 1
    assert pii.detect(nothing).count() == 0


def test_language_is_learned_and_letters_are_needed(spark, awkward, nothing):
    docs = table(spark, SF, "documents", "doc_id", "text", "lang")
    model = language_id.LanguageModel.fit(docs)
    right = language_id.identify(docs, model).join(docs.select("doc_id", "lang"), "doc_id").where("held_out")
    assert right.where("lang_pred = lang").count() >= 0.98 * right.count()
    assert all(0 <= r["score"] <= 1 for r in right.collect())
    assert [model.predict(x)[0] for x in (None, "", "123 !", "²")] == ["und"] * 4
    assert model.predict("the and of")[0] == "en"
    assert language_id.identify(awkward, model).count() == awkward.count()
    assert language_id.identify(nothing, model).count() == 0
    none = language_id.LanguageModel.fit(nothing.select("doc_id", "text", "lang"))
    assert {r["lang_pred"] for r in language_id.identify(awkward, none).collect()} == {"und"}


def test_language_model_never_sees_held_out_rows(spark):
    docs = table(spark, SF, "documents", "doc_id", "text", "lang")
    odd = docs.withColumn("lang", F.when(language_id.held_out(), "zz").otherwise(F.col("lang")))
    assert "zz" not in language_id.LanguageModel.fit(odd).langs


def test_languages_equal_plain_python(spark):
    """Counts, log frequencies, back-off and posteriors of the whole query, from strings instead of hashes."""
    import collections
    import math
    import zlib

    sf = "/root/testdata/sf0.001"
    rows = [tuple(r) for r in table(spark, sf, "documents", "doc_id", "text", "lang").collect()]
    held = lambda d: zlib.crc32(str(d).encode()) % 5 == 0
    counts: dict = collections.defaultdict(lambda: collections.defaultdict(collections.Counter))
    for d, text, lang in rows:
        if not held(d) and lang and text is not None:
            for word in re.findall(r"[^\W\d_]+", text.lower()):
                counts[0][lang][word] += 1
                for n in range(1, 5):
                    padded = f" {word} " if n > 1 else word
                    counts[n][lang].update(padded[k : k + n] for k in range(len(padded) - n + 1))
    langs = sorted(counts[0])
    total = {(n, x): counts[n][x].total() for n in range(5) for x in langs}
    log = lambda n, x, g: math.log(counts[n][x][g] / total[n, x]) if g in counts[n][x] else -7 * math.log(10)

    def word_scores(word):
        if any(word in counts[0][x] for x in langs):
            return [log(0, x, word) for x in langs]
        for n in range(4, 0, -1):
            padded = f" {word} " if n > 1 else word
            grams = [g for g in (padded[k : k + n] for k in range(len(padded) - n + 1)) if any(g in counts[n][x] for x in langs)]
            if grams:
                return [sum(log(n, x, g) for g in grams) / len(grams) for x in langs]
        return [0.0] * len(langs)

    got = {r["doc_id"]: r for r in language_id.op9_language_id(spark, sf).collect()}
    assert len(got) == len(rows)
    for d, text, _ in rows:
        sums = [sum(x) for x in zip(*map(word_scores, re.findall(r"[^\W\d_]+", (text or "").lower())), strict=True)]
        assert got[d]["held_out"] == held(d)
        if not sums:
            assert (got[d]["lang_pred"], got[d]["score"]) == ("und", 0.0)
            continue
        odds = [math.exp(x - max(sums)) for x in sums]
        assert got[d]["lang_pred"] == langs[odds.index(max(odds))] and got[d]["score"] == pytest.approx(max(odds) / sum(odds), abs=1e-3)


def plain_features(text):
    """The statistics of quality.features, one by one."""
    words, lines = (text or "").split(), (text or "").split("\n")
    if not words:
        return [0.0] * quality.WIDTH
    import collections
    import math

    n, counts = len(words), collections.Counter(words)
    marks = collections.Counter(c for c in text if not c.isspace() and not re.match(r"\w", c))
    total = sum(marks.values())
    stops = marks["."] + marks["!"] + marks["?"]
    letters = sum(c.isalpha() for c in text) if len(text) < 200 else len(text) - total - n
    full = [x for x in lines if x.strip()]
    mean = sum(map(len, words)) / n
    capitals = sum("A" <= c <= "Z" or "À" <= c <= "Ö" or "Ø" <= c <= "Þ" for c in text)
    return [
        1, math.log(1 + len(text)), math.log(1 + n), len(counts) / n, sum(1 for c in counts.values() if c == 1) / n, max(counts.values()) / n,
        sum(words[k] == words[k + 1] for k in range(n - 1)) / n, len({(words[k], words[k + 1]) for k in range(n - 1)}) / max(1, n - 1), len(counts) / n**0.5,
        capitals / max(1, letters), sum(c in "0123456789" for c in text) / len(text), total / len(text), max(marks.values(), default=0) / n, (marks["!"] + marks["?"]) / n, (total - stops - marks[","]) / n,
        stops / n, mean, (sum((len(w) - mean) ** 2 for w in words) / n) ** 0.5, max(map(len, words)) / 20, len(set(full)) / max(1, len(full)), n / len(full), sum(x.rstrip()[-1] in '.!?…"\'»”' for x in full) / len(full),
    ]


def test_quality_scores_equal_plain_python(spark):
    import math

    docs, labels = table(spark, "/root/testdata/sf0.001", "documents", "doc_id", "text"), table(spark, "/root/testdata/sf0.001", "labels", "doc_id", "quality")
    model = quality.learn(docs, labels)
    got = {r["doc_id"]: r for r in quality.score(docs, model).collect()}
    w1, b1, w2, direct, b2 = (w.tolist() for w in model.weights)
    for r in docs.collect():
        x = plain_features(r["text"])
        assert quality.features(r["text"]) == pytest.approx(x)
        x = [max(-6, min(6, (v - c) / s)) for v, c, s in zip(x, model.centre.tolist(), model.spread.tolist())]
        hidden = [math.tanh(sum(v * w1[i][k] for i, v in enumerate(x)) + b1[k]) for k in range(quality.HIDDEN)]
        z = sum(h * w for h, w in zip(hidden, w2)) + sum(v * w for v, w in zip(x, direct)) + b2
        own = got[r["doc_id"]]
        assert own["score"] == pytest.approx(1 / (1 + math.exp(-z)), abs=1e-9) and own["predicted"] == (own["score"] >= 0.3)


def test_quality_is_learned_from_positives(spark, awkward, nothing):
    docs, labels = table(spark, "/root/testdata/sf0.1", "documents", "doc_id", "text"), table(spark, "/root/testdata/sf0.1", "labels", "doc_id", "quality")
    found = quality.score(docs, quality.learn(docs, labels)).join(labels, "doc_id").where("held_out")
    assert found.where("predicted = quality").count() >= 0.95 * found.count()
    model = quality.learn(nothing, labels)
    assert {r["score"] for r in quality.score(awkward, model).collect()} == {0.5}
    assert quality.score(nothing, model).count() == 0


def test_risk_and_prior_on_known_mixture():
    import numpy as np

    rng = np.random.default_rng(2)
    good, bad = rng.normal(0, 1, (6000, 4)), rng.normal(3, 1, (6000, 4))
    unlabelled = np.concatenate([good[3000:], bad[:2000]])[rng.permutation(5000)]
    assert quality.estimated_prior(good[:3000], unlabelled) == pytest.approx(0.6, abs=0.08)
    weights = quality.minimise(good[:3000], unlabelled, 0.6)
    assert (quality.forward(good, weights)[0] > 0).mean() > 0.95 and (quality.forward(bad, weights)[0] < 0).mean() > 0.95


SCHEMAS = {"f": {"x": {"type": "string", "required": True}, "y": {"type": "array"}, "z": {"type": "integer", "enum": [1, 2]}}}


def test_tool_calls(spark):
    calls = '{"tool_calls":[{"id":"a","name":"f","arguments":{"y":[1,{"b":2,"a":1.5}],"x":"q"}},{"id":"b","name":"f","arguments":{"x":3,"w":1,"z":9},"after":["a"]},{"id":"a","name":"f","arguments":{}}]}'
    loop = '{"tool_calls":[{"id":"a","name":"g","arguments":"zz","after":["b"]},{"id":"b","name":"g","arguments":{},"after":["a"]}]}'
    rows = [(1, 0, "user", "hi"), (1, 1, "assistant", calls), (1, 2, "tool", '{"tool_call_id":"b","content":"rb"}'), (1, 3, "tool", '{"tool_call_id":"a","content":"ra"}'), (1, 4, "tool", '{"tool_call_id":"zz"}'), (2, 0, "assistant", loop), (2, None, None, None), (None, 1, "tool", "{broken")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").withColumn("status", F.lit("x"))
    out = chat.link(chat.entries(df), SCHEMAS).orderBy("conv_id", "place_turn", "place_k", "depth").collect()
    one = [(r["kind"], r["call_id"], r["status"]) for r in out if r["conv_id"] == 1]
    assert one == [
        ("text", None, "ok"), ("call", "a", "ok"), ("call", "a", "invalid: missing x"), ("result", "a", "ok"),
        ("call", "b", "invalid: not allowed z, not string x, unexpected w"), ("result", "b", "ok"), ("result", "zz", "orphan"),
    ]
    assert {r["status"] for r in out if r["conv_id"] == 2 and r["kind"] == "call"} == {"cyclic"}
    assert next(r["json"] for r in out if r["call_id"] == "a") == '{"arguments":{"x":"q","y":[1,{"a":1.5,"b":2}]},"call_id":"a","role":"assistant","tool":"f","type":"call"}'
    assert len(out) == 11
    assert chat.link(chat.entries(df.where("conv_id < 0")), SCHEMAS).count() == 0


def test_conversations_equal_their_sql(spark, sql):
    columns, want = sql(chat.OP1_SQL, conversations=SF)
    got = chat.op1_tool_calls(spark, SF).select(columns).collect()
    assert sorted(map(str, map(tuple, got))) == sorted(map(str, want))
    moved = chat.op1_tool_calls(spark, SF).where("place_turn != turn")
    assert moved.where("kind = 'call'").count() > 30 and moved.where("kind = 'result'").count() > 30 and moved.where("depth = 0").count() == 0


def brute_places(nodes, edges):
    """place, depth and cyclic of nodes {(turn, k)} whose edges (node, on) say what comes earlier."""
    at = {n: n for n in nodes}
    for _ in nodes:
        for n, on in edges:
            at[n] = max(at[n], at[on])
    beside = {n: {on for m, on in edges if m == n and at[on] == at[n]} for n in nodes}
    depth = {}
    while True:
        free = {n: 1 + max((depth[on] for on in beside[n]), default=-1) for n in nodes if n not in depth and beside[n] <= depth.keys()}
        if not free:
            return {n: (*(at[n] if n in depth else n), depth.get(n, 0), n not in depth) for n in nodes}
        depth |= free


def test_order_keeps_dependencies_and_finds_cycles(spark):
    import random

    rng = random.Random(6)
    rows, arcs, want = [], [], {}
    for conv in range(12):
        nodes = [(t, 0) for t in range(12)]
        edges = {tuple(rng.sample(nodes, 2)) for _ in range(rng.choice([3, 8, 14]))} | ({((2, 0), (2, 0))} if conv == 3 else set())
        if conv == 0:
            edges = {((t, 0), (t + 1, 0)) for t in range(11)}  # one long chain, backwards
        rows += [(conv, t, k) for t, k in nodes]
        arcs += [(conv, *a, *b) for a, b in edges]
        want |= {(conv, *n): place for n, place in brute_places(nodes, edges).items()}
    node = lambda t, k: F.struct(F.col(t).alias("turn"), F.col(k).alias("k"), F.lit("").alias("of"))
    entries = spark.createDataFrame(rows, "conv_id long, turn long, k long").select("conv_id", node("turn", "k").alias("node"), F.lit("x").alias("at_all"))
    edges = spark.createDataFrame(arcs, "conv_id long, t long, k long, u long, l long").select("conv_id", node("t", "k").alias("node"), node("u", "l").alias("on_node"))
    got = {(r["conv_id"], r["node"]["turn"], r["node"]["k"]): (*r["place"], r["cyclic"]) for r in chat.ordered(entries, edges).collect()}
    assert got == want and any(x[3] for x in want.values())


def test_repeated_and_long_calls(spark):
    call = '{"tool_calls":[{"id":"a","name":"f","arguments":{"x":"%s"}}]}' % ("long " * 40_000)
    rows = [(1, 0, "assistant", call), (1, 0, "assistant", call), (1, 1, "tool", '{"tool_call_id":"a","content":"r"}'), (1, 1, "tool", '{"tool_call_id":"a","content":"r"}')]
    out = chat.link(chat.entries(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")), SCHEMAS).collect()
    assert sorted(r["status"] for r in out) == ["duplicate", "ok", "ok", "ok"] and {r["n_results"] for r in out} == {2}


def test_conversations_in_awkward_rows(spark):
    rows = [(None, 0, "user", "q"), (1, None, "user", None), (1, 0, None, "x"), (1, 0, "user", ""), (1, 0, "user", ""), (1, 1, "assistant", "a"), (1, 2, "user", "b")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").withColumn("kind", F.lit(3))
    out = chat.link(chat.exchanges(df), chat.REPLY)
    assert out.count() == len(rows) and sorted(r["status"] for r in out.where("conv_id = 1 and kind = 'call' and turn = 0").collect()) == ["duplicate", "ok"]
    assert chat.link(chat.exchanges(df.where("turn > 9")), chat.REPLY).count() == 0
