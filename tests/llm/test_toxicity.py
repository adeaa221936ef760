import random

from pyspark.sql import functions as F

from minimax_cuts.llm.queries import op4_toxic_clauses
from minimax_cuts.llm.toxicity import CONTEXT, END, REPORT, THREAT_WEIGHT, Grammar, drop_toxic, fit_logistic, negation, score, switch, target, train


def corpus(n=400, seed=1):
    r = random.Random(seed)
    word = lambda: "".join(r.choice(["an", "er", "on", "the", "ti", "ou"]) for _ in range(r.randint(1, 3)))
    rows = []
    for i in range(n):
        toxic = i % 5 == 0
        words = [word() for _ in range(r.randint(20, 120))]
        if toxic:
            for _ in range(r.randint(2, 5)):
                words.insert(r.randrange(len(words)), r.choice(["idiot", "scum", "vequ" + word(), "vequ" + word()]))
        rows.append((i, " ".join(words) + ".", int(toxic)))
    return rows


def test_learns_words_and_beginnings(spark):
    rows = corpus()
    docs = spark.createDataFrame(rows, "doc_id long, text string, toxic int")
    grammar = train(docs.drop("toxic"), docs.select("doc_id", "toxic"), use=F.col("doc_id") % 4 != 0)
    assert grammar.insult("idiot") > 1.5 and grammar.insult("vequxyz") > 1.5 and grammar.insult("the") == 0
    got = {r.doc_id: r.score for r in score(docs, grammar).collect()}
    held = [(got[i], y) for i, _, y in rows if i % 4 == 0]
    assert sum((s >= 0.5) == bool(y) for s, y in held) / len(held) > 0.95
    kept = drop_toxic(docs, grammar)
    assert kept.columns == docs.columns and {r.doc_id for r in kept.collect()} == {i for i, s in got.items() if s < 0.5}


def test_clause_states():
    grammar = Grammar({"idiot$": 4.0})
    total = lambda t: grammar.features(t)[0]
    plain = total("he sees an idiot here")
    assert total("an idiot") < total("you idiot")
    assert total("you are not an idiot") < total("you are an idiot")
    assert total("it was said idiot") < total("idiot")
    assert total("not this. an idiot") == total("an idiot")
    assert total("not one two three four idiot") == total("idiot")
    assert total("kill") == 0 and total("kill you") > 0
    assert grammar.features("idiot. idiot")[3] == 2 and plain > 0 and total("") == 0


def test_composition():
    """The table does what its parts do one by one."""
    parts = (negation(), switch(REPORT, 0.6), target())
    r = random.Random(0)
    for _ in range(50):
        states, state = [0, 0, 0], 0
        for symbol in [r.randrange(END + 1) for _ in range(30)]:
            wanted = 1.0
            for i, part in enumerate(parts):
                states[i], scale = part.step[states[i]][symbol]
                wanted *= scale
            state, scale = CONTEXT.step[state][symbol]
            assert abs(scale - wanted) < 1e-12
            assert CONTEXT.ends()[state] == ((1.25, 1.25) if states[2] else (1.0, 0.0))
    assert len(CONTEXT.step) == 4 * 2 * 2


def test_held_out_accuracy(spark):
    sf = "/root/testdata/sf0.1"
    rows = op4_toxic_clauses(spark, sf).where("held_out").join(spark.read.parquet(f"{sf}/labels.parquet"), "doc_id").collect()
    right = sum(r.predicted == r.toxic for r in rows) / len(rows)
    assert len(rows) > 500 and right > 0.97, right


def test_logistic_separates():
    import numpy as np

    x = np.array([[0.0], [0.1], [0.9], [1.0]])
    w = fit_logistic(x, np.array([0, 0, 1, 1]), ridge=1e-3)
    assert w[0] < 0 < w[0] + w[1]


def test_defined_cases(spark):
    rows = [(1, None), (2, ""), (3, "kill you"), (3, "kill you"), (None, "x"), (4, "w " * 300000)]
    docs = spark.createDataFrame([(i, t, 0.5) for i, t in rows], "doc_id long, text string, score double")
    for labels in ([], [(1, None), (2, 0)], [(None, 1), (9, 1)]):
        grammar = train(docs, spark.createDataFrame(labels, "doc_id long, toxic int"))
        out = score(docs, grammar).collect()
        assert len(out) == 6 and all(0 <= r.score <= 1 for r in out) and out[0].score == out[1].score
        assert drop_toxic(docs, grammar).columns == docs.columns
    assert score(docs.limit(0), Grammar()).collect() == []


def plain_score(grammar, text):
    """The clauses of a text read rule by rule, without tables: sum, density, largest, number, length, and the logistic function."""
    import math
    import re

    from minimax_cuts.llm import toxicity as T

    total = largest = matched = n = 0
    seen = {}
    for clause in re.split(r"[.;!?…\n]", (text or "").lower()):
        words = re.findall(r"[^\W\d_]+(?:['’][^\W\d_]+)?", clause)
        n += len(words)
        kind = lambda w: "insult" if grammar.insult(w) else "threat" if w in grammar.threats else "target" if w in T.TARGETS else "negation" if w in T.NEGATIONS else "report" if w in T.REPORTING else ""
        kinds, insults, threats = [kind(w) for w in words], 0.0, 0.0
        for i, (w, k) in enumerate(zip(words, kinds)):
            scale = (0.4 if "negation" in kinds[max(0, i - 3) : i] else 1.0) * (0.6 if "report" in kinds[:i] else 1.0)
            if k == "insult":
                seen[w] = seen.get(w, 0) + 1
                insults += grammar.insult(w) * scale / seen[w]
            elif k == "threat":
                threats += grammar.threats[w] * scale
        value = insults * 1.25 + threats * 1.25 if "target" in kinds else insults
        if value:
            total, largest, matched = total + value, max(largest, value), matched + 1
    x = (1.0, math.log1p(total), math.log1p(10 * total / (n + 10)), math.log1p(largest), math.log1p(matched), math.log1p(n) / 4)
    return 1 / (1 + math.exp(-max(-40.0, min(40.0, sum(a * b for a, b in zip(grammar.coefficients, x))))))


def test_query_equals_plain_rules(spark):
    """Every document of a table, scored clause by clause without the composed table."""
    import zlib

    sf = "/root/testdata/sf0.01"
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    held = F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 == 0
    grammar = train(docs, labels, use=~held)
    texts = {r.doc_id: r.text for r in docs.collect()}
    rows = op4_toxic_clauses(spark, sf).collect()
    assert len(rows) == len(texts) and any(r.predicted for r in rows)
    for r in rows:
        assert abs(r.score - plain_score(grammar, texts[r.doc_id])) < 1e-9 and r.predicted == (r.score >= 0.5)
        assert r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0)


def test_threats_get_the_weight_that_labels_give(spark):
    r = random.Random(2)
    rows = [(i, " ".join([*(r.choice(["an", "er", "on"]) for _ in range(20)), *(["burn"] if i % 2 else ["beat you"]), "idiot" if i % 4 == 0 else "or"]) + ".", int(i % 4 == 0)) for i in range(400)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, toxic int")
    grammar = train(docs.drop("toxic"), docs.select("doc_id", "toxic"))
    assert grammar.threats["burn"] < THREAT_WEIGHT == grammar.threats["kill"]
    assert "beat" not in grammar.threats or grammar.threats["beat"] < THREAT_WEIGHT or grammar.insult("beat")
