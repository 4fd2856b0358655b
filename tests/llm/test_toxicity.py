import zlib

from tilecube.llm import toxicity as T


def distance(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        row, old = [i], row
        for j, y in enumerate(b, 1):
            row.append(min(old[j] + 1, row[-1] + 1, old[j - 1] + (x != y)))
    return row[-1]


def test_automaton_equals_distance():
    import random

    rng = random.Random(5)
    terms = [("abcab", False, 1.0), ("abacabab", False, 1.0), ("aacbbcaacb", False, 1.0), ("abc", False, 1.0)]
    lex = T.Lexicon(terms)
    for _ in range(4000):
        w = "a" + "".join(rng.choice("abc") for _ in range(rng.randrange(0, 11)))
        most = 0 if len(w) < 5 else 1 if len(w) < 9 else 2
        want = min(((distance(w, t), i) for i, (t, _, _) in enumerate(terms) if distance(w, t) <= most), default=None)
        assert lex.match(w) == (want and (want[1], want[0])), w


def test_misspelt_quoted_and_prefix():
    lex = T.Lexicon([("idiot", False, 3.0), ("moron", False, 3.0), ("réeux", True, 2.0)], frozenset({"idiom"}))
    f = dict(zip(T.FEATURES, T.features("you idiott and m0ron", lex), strict=True))
    assert f["fuzzy"] > 0 and f["exact"] == 0
    assert T.features("an idiom", lex) is None and T.features("", lex) is None
    f = dict(zip(T.FEATURES, T.features("they said idiot again", lex), strict=True))
    assert f["quoted"] > 0 and f["exact"] == 0
    f = dict(zip(T.FEATURES, T.features('the word "idiot" is rude', lex), strict=True))
    assert f["quoted"] > 0 and f["exact"] == 0
    assert dict(zip(T.FEATURES, T.features("réeuxment", lex), strict=True))["prefix"] > 0


def test_apostrophes_are_no_quotation():
    lex = T.Lexicon([("idiot", False, 3.0), ("fool", False, 3.0)])

    def of(text):
        return dict(zip(T.FEATURES, T.features(text, lex), strict=True))

    for abuse in ("you're such an idiot, don't deny it", "you are such an idiot and a fool", "the dogs' idiot isn't theirs", "'tis you, idiot, don't", 'he wrote. the end " of a long line you idiot', 'the "book" is for an idiot like "you"'):
        assert of(abuse)["quoted"] == 0 and of(abuse)["exact"] > 0, abuse
    for quote in ("the word 'idiot' is rude", "“what an idiot”, it goes", "«quel idiot»", "as in 'don't be an idiot' there"):
        assert of(quote)["quoted"] > 0 and of(quote)["exact"] == 0, quote


def test_beginnings_and_first_letters_may_be_misspelt():
    lex = T.Lexicon([("schwach", True, 2.0), ("moronic", False, 3.0)])
    assert lex.match("schwachkopf") == (0, 0) and lex.match("schwchkopf") == (0, 1) and lex.match("xchwachkopf") == (0, 1)
    assert lex.match("noronic") == (1, 1) and lex.match("schw") is None and lex.match("blumentopf") is None
    assert T.Lexicon([("abc", True, 2.0)]).match("xbcdefgh") is None


def brute_terms(rows):
    """Terms by plain counting."""
    import collections
    import math

    n, has = collections.Counter(y for y, _ in rows), (collections.Counter(), collections.Counter())
    for y, t in rows:
        has[y].update(T.forms_of(t))
    out = []
    for f, a in has[1].items():
        b, m = has[0][f], (a + has[0][f]) / len(rows)
        z = (a / n[1] - b / n[0]) / math.sqrt(max(m * (1 - m) * (1 / n[1] + 1 / n[0]), 1e-12))
        odds = math.log((a + 0.5) / (n[1] + 1)) - math.log((b + 0.5) / (n[0] + 1))
        if a >= T.LEAST_TEXTS and z > T.EVIDENCE and odds >= T.LEAST_ODDS * (0.7 if f[1] else 1):
            out.append({"form": f[0], "prefix": f[1], "z": z, "odds": odds})
    return out


def test_learning_equals_plain_counting_and_scores_the_query(spark, sf_dir):
    docs, labels = (spark.read.parquet(f"{sf_dir.replace('0.001', '0.01')}/{t}.parquet") for t in ("documents", "labels"))
    model = T.learn(docs, labels)
    toxic = {r.doc_id: r.toxic for r in labels.collect() if zlib.crc32(str(r.doc_id).encode()) % 5}
    texts = {r.doc_id: r.text or "" for r in docs.select("doc_id", "text").collect()}
    rows = [(y, texts[i]) for i, y in toxic.items() if i in texts]
    want = T.chosen_terms(brute_terms(rows))
    assert {t[:2] for t in model.terms} == {t[:2] for t in want} and model.terms
    for r in T.op7_toxicity(spark, sf_dir.replace("0.001", "0.01")).collect()[:200]:
        assert abs(r.score - model.score(texts[r.doc_id])) < 1e-9


def test_copies_are_one_piece_of_evidence(spark):
    import random

    rng = random.Random(11)

    def prose(n):
        return ["".join(rng.choice("bdfglmnprstaeiou") for _ in range(rng.randrange(5, 12))) for _ in range(n)]

    texts, toxic = [], []
    one = prose(120)
    for _ in range(150):  # copies with an own word at the end, and one word changed
        words = one[:]
        words[rng.randrange(120)] = "changed"
        texts.append(" ".join([*words, "grobian", *prose(1)]))
        toxic.append(1)
    for _ in range(150):
        words = prose(60)
        words[rng.randrange(60)] = "grobian"
        texts.append(" ".join(words))
        toxic.append(1)
    for _ in range(300):
        texts.append(" ".join(prose(60)))
        toxic.append(0)
    docs = spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "doc_id long, text string")
    labels = spark.createDataFrame([(i, 1, y) for i, y in enumerate(toxic)], "doc_id long, quality int, toxic int")
    model = T.learn(docs, labels)
    assert [t[:2] for t in model.terms] == [("grobian", False)]
    rows = docs.select("doc_id", T.F.lit(1).alias("y"), "text")
    kept = {r.doc_id for r in T.without_copies(rows.where("doc_id < 300")).collect()}
    assert len(kept & set(range(150))) == 1 and set(range(150, 300)) <= kept
    blank = spark.createDataFrame([(1, 1, None), (2, 1, ""), (3, 1, "a b"), (4, 1, "a b"), (5, 0, "a b")], "doc_id long, y int, text string")
    assert {r.doc_id for r in T.without_copies(blank).collect()} == {1, 2, 3, 5} and T.without_copies(blank.limit(0)).count() == 0


def test_held_out_accuracy(spark):
    sf = "/root/testdata/sf0.1"
    truth = {r.doc_id: r.toxic for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    rows = T.op7_toxicity(spark, sf).collect()
    assert len(rows) == spark.read.parquet(f"{sf}/documents.parquet").count()
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0) and 0 <= r.score <= 1 and r.predicted == (r.score >= 0.5) for r in rows)
    held = [(r.predicted, truth[r.doc_id]) for r in rows if r.held_out and r.doc_id in truth]
    hit = sum(p and y for p, y in held)
    assert hit / sum(p for p, _ in held) > 0.95 and hit / sum(y for _, y in held) > 0.85


def test_nulls_and_no_labels(spark):
    df = spark.createDataFrame([(1, None, "z"), (None, "x", "z"), (2, "", "z"), (2, "", "z")], "doc_id long, text string, score string")
    none = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    m = T.learn(df, none)
    assert [(r.score, r.predicted) for r in T.score_toxicity(df, m).collect()] == [(0.0, 0)] * 4
    assert T.score_toxicity(df.limit(0), m).count() == 0
