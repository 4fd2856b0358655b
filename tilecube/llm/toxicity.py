"""Toxicity: a lexicon trie met with Levenshtein automata, and context windows that tell quotes from abuse.

Learning, from a bounded sample of labelled rows: terms are words, or word beginnings (for languages that inflect or
compound), that occur clearly more in toxic texts: a test of the two shares decides, with `evidence` standard errors. Copies of
one text aren't independent evidence, so one of them is learned from. The terms form a trie. For a word of a text, the
Levenshtein automaton (bit-parallel, one mask of states for each number of errors) walks the trie and is left as soon as
it has no live state; so a misspelled term is found without trying every term. Each hit is weighed
by its context: between a pair of quotation marks that aren't far apart, or after a reporting word, it is a quotation. An
apostrophe inside a word is no such mark. A logistic regression on these counts gives the score.

Bounds: `toxic_rows` and `clean_rows` labelled documents, of which an id's smallest text counts. Forms are counted and features worked out in
tasks; the driver gets ids, the terms that pass the test, words of clean texts that are near a term, and each sampled text's
features. Scores see whole texts and every row.

Defined results: null and empty texts and texts without hits get the score of no evidence; without labelled
rows of both classes that is 0 for all; repeated rows are scored each; columns other than id and
text aren't read for scores, and labels only to learn.
"""

from __future__ import annotations

import bisect
import math
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tilecube.llm.common import dropped, held_out, per_batch, table, text_groups, written
from tilecube.llm.samples import smallest_by_hash
from tilecube.llm.sketches import BAND_SIZE, BANDS, mix, registers, shingle_sets

TOXIC_ROWS, CLEAN_ROWS = 1500, 3000
LEAST_TEXTS, EVIDENCE, LEAST_ODDS, LEAST_PREFIX, MOST_PREFIX = 5, 6.0, 2.5, 4, 10
WINDOW = 6
COPY_SHINGLE = 5
#: Words of so many letters may have an error in the first one.
FIRST_LETTER = 6
WORD = re.compile(r"\w[\w@$*]*")
#: Words that announce somebody else's words, quotation marks, and signs written for letters.
REPORTING = frozenset("said says saying quote quoted quotes wrote called calls reported dijo dicho cita dit cité sagte zitat nannte".split())
QUOTED = re.compile(r"""["“”„][^"“”„\n]{1,200}["“”]|[«»][^«»\n]{1,200}[«»]|(?<!\w)['‘’](?=\w)(?:[^'‘’\n]|(?<=\w)['’](?=\w)){1,200}(?<=[\w.,!?])['’](?!\w)""")
LEET = str.maketrans("013457@$", "oieastas")
FEATURES = ("exact", "exact_kinds", "prefix", "prefix_kinds", "fuzzy", "quoted", "window", "density")


def errors_allowed(letters: int) -> int:
    return 0 if letters < 5 else 1 if letters < 9 else 2


def letters_of(word: str) -> int:
    """A set of letters as bits; letters that share a bit make it smaller, so what is missing is never overrated."""
    bits = 0
    for c in word:
        bits |= 1 << (ord(c) & 63)
    return bits


class Lexicon:
    """Terms in a trie: a node is (its term's number and whether it stands for a beginning, or None, and its branches).

    A branch is (character, letters that all terms below it have, node). An error adds one new letter at most, so a branch
    of which a word lacks more letters than it may have errors isn't entered.
    """

    def __init__(self, terms: list[tuple[str, bool, float]], common: frozenset[str] = frozenset()):
        self.terms, self.common = terms, common
        grown: dict = {}
        for i, (word, prefix, _) in enumerate(terms):
            node = grown
            for c in word:
                node = node.setdefault(c, {})
            node[""] = (i, prefix)
        self.trie = self._node(grown)[0]
        self.starts = frozenset(c for c, _, _ in self.trie[1])
        self.known = _Known(self)

    def _node(self, grown: dict) -> tuple[tuple, int]:
        term, shared, branches = grown.get(""), -1, []
        if term is not None:
            shared = letters_of(self.terms[term[0]][0])
        for c, below in grown.items():
            if c != "":
                node, letters = self._node(below)
                branches.append((c, letters, node))
                shared &= letters
        return (term, branches), shared

    def match(self, word: str) -> tuple[int, int] | None:
        """(term's number, errors) of the nearest term; None if there is none.

        Errors are allowed for words of five letters on (one) and nine on (two) that clean texts don't use, in the first
        letter from FIRST_LETTER letters on; a beginning allows them by its own length.
        """
        n = len(word)
        if word in self.common or (n < FIRST_LETTER and word[:1] not in self.starts):
            return None
        most = errors_allowed(n)
        lacked = ~letters_of(word)
        first = [x for x in self.trie[1] if (x[1] & lacked).bit_count() <= most and (n >= FIRST_LETTER or x[0] == word[0])]
        if not first:
            return None
        at: dict[str, int] = {}
        for i, c in enumerate(word):
            at[c] = at.get(c, 0) | 1 << i
        best: tuple[int, int] | None = None
        start = [(1 << (e + 1)) - 1 for e in range(most + 1)]  # with e errors, e letters of the word may be left out
        stack = [(None, first, start, 0)]
        while stack:
            term, branches, live, depth = stack.pop()
            if term is not None:
                i, prefix = term
                if prefix:
                    e = next((e for e, s in enumerate(live[: errors_allowed(depth) + 1]) if s), None)
                    if e is not None and (best is None or e < best[1] or (e == best[1] and depth > len(self.terms[best[0]][0]))):
                        best = (i, e)
                else:
                    e = next((e for e, s in enumerate(live) if s >> n & 1), None)
                    if e is not None and (best is None or (e, i) < (best[1], best[0])):
                        best = (i, e)
            for c, letters, (below, further) in branches:
                if (letters & lacked).bit_count() > most:
                    continue
                m = at.get(c, 0)
                states = [(live[0] & m) << 1]
                for e in range(1, most + 1):
                    states.append((live[e] & m) << 1 | live[e - 1] | live[e - 1] << 1 | states[e - 1] << 1)
                if any(states):
                    stack.append((below, further, states, depth + 1))
        return best


class _Known(dict):
    """What words match, for words seen in this process; emptied when it holds a million."""

    def __init__(self, lexicon: Lexicon):
        super().__init__()
        self.lexicon = lexicon

    def __missing__(self, word: str):
        if len(self) >= 1 << 20:
            self.clear()
        got = self.lexicon.match(word)
        if got is None and (plain := word.translate(LEET)) != word and not word.isdigit():
            got = self.lexicon.match(plain)
            got = got and (got[0], max(1, got[1]))
        self[word] = got
        return got


def features(text: str, lexicon: Lexicon) -> np.ndarray | None:
    """Counts of a text, or None if no word of it matches."""
    words = WORD.findall(text.lower())
    hits = [(i, h) for i, h in enumerate(map(lexicon.known.__getitem__, words)) if h]
    if not hits:
        return None
    low = text.lower()
    spans = [m.span() for m in WORD.finditer(low)]
    quotes = [m.span() for m in QUOTED.finditer(low)]
    opens = [a for a, _ in quotes]
    got = dict.fromkeys(FEATURES, 0.0)
    kinds: dict[str, set] = {"exact": set(), "prefix": set()}
    abuse = []
    for i, (term, errors) in hits:
        _, prefix, weight = lexicon.terms[term]
        k = bisect.bisect_right(opens, spans[i][0]) - 1
        inside = k >= 0 and spans[i][1] <= quotes[k][1]
        if inside or not REPORTING.isdisjoint(words[max(0, i - WINDOW) : i]):
            got["quoted"] += weight
            continue
        name = "fuzzy" if errors else "prefix" if prefix else "exact"
        got[name] += weight
        if name in kinds:
            kinds[name].add(words[i])
        abuse.append(i)
    got["exact_kinds"], got["prefix_kinds"] = len(kinds["exact"]), len(kinds["prefix"])
    got["window"] = max((sum(1 for j in abuse if 0 <= j - i <= WINDOW) for i in abuse), default=0)
    got["density"] = 1000 * len(abuse) / (len(words) + 50)
    return np.log1p(np.array([got[k] for k in FEATURES]))


def forms_of(text: str) -> set[tuple[str, bool]]:
    """(word or beginning, whether it is a beginning) of a text."""
    words = set(WORD.findall(text.lower()))
    return {(w, False) for w in words if 2 < len(w) <= 40} | {(w[:k], True) for w in words for k in range(LEAST_PREFIX, min(len(w), MOST_PREFIX) + 1)}


def copy_keys(texts: list[str]) -> list[list[int]]:
    """For each text a key for each band of its registers of word shingles; none without words."""
    bands = np.arange(BANDS, dtype=np.uint64) << np.uint64(48)
    out = []
    for a, b in text_groups(texts):
        for s in shingle_sets(texts[a:b], COPY_SHINGLE):
            keys = np.zeros(0, np.uint64)
            if len(s):
                r = registers(s).reshape(BANDS, BAND_SIZE).astype(np.uint64)
                keys = mix(bands)
                for j in range(BAND_SIZE):
                    keys = mix(keys ^ r[:, j])
            out.append(keys.view(np.int64).tolist())
    return out


def without_copies(rows: DataFrame) -> DataFrame:
    """Rows (doc_id, y, text) but those that share a band with a smaller id of their class, as texts with a similarity of 0.8 do."""

    def fn(batch: pa.RecordBatch) -> pa.RecordBatch:
        keys = copy_keys([t or "" for t in batch.column(2).to_pylist()])
        return pa.record_batch([batch.column(0), batch.column(1), pa.array(keys, pa.list_(pa.int64()))], ["doc_id", "y", "keys"])

    keys = per_batch(rows.select("doc_id", "y", "text"), fn, "doc_id long, y int, keys array<long>").select("doc_id", "y", F.explode("keys").alias("key"))
    first = F.min("doc_id").over(Window.partitionBy("y", "key"))
    copies = keys.select("doc_id", (F.col("doc_id") > first).alias("later")).where("later").select("doc_id").distinct()
    return rows.join(F.broadcast(copies), "doc_id", "left_anti")


def form_counts(rows: DataFrame) -> DataFrame:
    """(form, prefix, a, b): in how many toxic and clean texts of (y, text) a form occurs."""

    def fn(batch: pa.RecordBatch) -> pa.RecordBatch:
        got = [(y, *f) for y, t in zip(*(c.to_pylist() for c in batch.columns), strict=True) for f in forms_of(t or "")]
        y, form, prefix = zip(*got, strict=True) if got else ((), (), ())
        return pa.record_batch([pa.array(y, pa.int32()), pa.array(form, pa.string()), pa.array(prefix, pa.bool_())], ["y", "form", "prefix"])

    each = per_batch(rows.select("y", "text"), fn, "y int, form string, prefix boolean")
    return each.groupBy("form", "prefix").agg(F.sum("y").alias("a"), F.sum(1 - F.col("y")).alias("b"))


def rated_forms(counts: DataFrame, toxic: int, clean: int, evidence: float = EVIDENCE) -> DataFrame:
    """(form, prefix, z, odds) of forms with enough evidence of the difference of two shares; rare chance forms stay below."""
    a, b = F.col("a"), F.col("b")
    odds = F.log((a + 0.5) / (toxic + 1)) - F.log((b + 0.5) / (clean + 1))
    m = (a + b) / F.lit(float(toxic + clean))
    z = (a / toxic - b / clean) / F.sqrt(F.greatest(m * (1 - m) * (1 / toxic + 1 / clean), F.lit(1e-12)))
    got = counts.select("form", "prefix", "a", z.alias("z"), odds.alias("odds"))
    return got.where((F.col("a") >= LEAST_TEXTS) & (F.col("z") > evidence) & (F.col("odds") >= F.when(F.col("prefix"), 0.7 * LEAST_ODDS).otherwise(LEAST_ODDS)))


def chosen_terms(rated: list) -> list[tuple[str, bool, float]]:
    """(term, whether a beginning, weight) without those that say nothing new."""
    kept: list[tuple[str, bool, float]] = []
    for r in sorted(rated, key=lambda r: (-r["z"], -len(r["form"]), r["form"], r["prefix"])):
        word, prefix = r["form"], r["prefix"]
        # A form that begins with a kept beginning, or is the beginning of a kept form with no better evidence, says nothing new.
        if not any((p and word.startswith(w)) or (prefix and w.startswith(word)) for w, p, _ in kept):
            kept.append((word, prefix, r["odds"]))
    return kept


def common_words(counts: DataFrame, terms: list[tuple[str, bool, float]]) -> frozenset[str]:
    """Words that several clean texts use and that only misspell a term."""

    def fn(batch: pa.RecordBatch) -> pa.RecordBatch:
        known = Lexicon(terms).known
        near = [w for w in batch.column(0).to_pylist() if (hit := known[w]) and hit[1] > 0]
        return pa.record_batch([pa.array(near, pa.string())], ["form"])

    return frozenset(r["form"] for r in per_batch(counts.where("NOT prefix AND b >= 2").select("form"), fn, "form string").collect())


def fit(x: np.ndarray, y: np.ndarray, weight: np.ndarray, ridge: float = 0.05, rounds: int = 60) -> np.ndarray:
    """Weights of a logistic regression with an intercept, by Newton steps."""
    a = np.column_stack([np.ones(len(x)), x])
    w = np.zeros(a.shape[1])
    keep = np.eye(len(w)) * ridge
    keep[0, 0] = 1e-6
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(a @ w, -30, 30)))
        step = np.linalg.solve((a * (weight * p * (1 - p))[:, None]).T @ a + keep, a.T @ (weight * (y - p)) - keep @ w)
        w += np.clip(step, -2, 2)
        if np.abs(step).max() < 1e-6:
            break
    return w


class Model:
    def __init__(self, terms=(), common=frozenset(), weights=None):
        self.terms, self.common, self.weights = list(terms), common, weights
        self.lexicon = None

    def __getstate__(self):
        return {"terms": self.terms, "common": self.common, "weights": self.weights, "lexicon": None}

    def score(self, text: str | None) -> float:
        if self.weights is None:
            return 0.0
        if self.lexicon is None:
            self.lexicon = Lexicon(self.terms, self.common)
        x = features(text or "", self.lexicon)
        z = self.weights[0] + (0 if x is None else float(self.weights[1:] @ x))
        return 1 / (1 + math.exp(-max(-30.0, min(30.0, z))))


def text_features(rows: DataFrame, lexicon: tuple) -> tuple[np.ndarray, np.ndarray]:
    """Features and classes of the sampled texts (y, text), worked out in tasks."""

    def fn(batch: pa.RecordBatch) -> pa.RecordBatch:
        lex = Lexicon(*lexicon)
        x = [features(t or "", lex) for t in batch.column(1).to_pylist()]
        return pa.record_batch([batch.column(0), pa.array([[0.0] * len(FEATURES) if v is None else v.tolist() for v in x], pa.list_(pa.float64()))], ["y", "x"])

    got = sorted((r["y"], list(r["x"])) for r in per_batch(rows.select("y", "text"), fn, "y int, x array<double>").collect())
    return np.array([x for _, x in got]).reshape(-1, len(FEATURES)), np.array([y for y, _ in got], float)


def learn(docs: DataFrame, labels: DataFrame, toxic_rows: int = TOXIC_ROWS, clean_rows: int = CLEAN_ROWS, evidence: float = EVIDENCE) -> Model:
    known = labels.where(~held_out(F.col("doc_id")) & F.col("toxic").isin(0, 1)).groupBy("doc_id").agg(F.max("toxic").cast("int").alias("y"))
    counts = {r["y"]: r["n"] for r in known.groupBy("y").agg(F.count("*").alias("n")).collect()}
    if len(counts) < 2:
        return Model()
    picked = smallest_by_hash(known.select("doc_id", "y", F.lit("").alias("text")), "y", {0: clean_rows, 1: toxic_rows}, counts)
    ids = docs.sparkSession.createDataFrame([(r["doc_id"], r["y"]) for r in picked], "doc_id long, y int")
    # Bounded by the two parameters, hence small enough to broadcast.
    sampled = written(docs.select("doc_id", "text").join(F.broadcast(ids), "doc_id").groupBy("doc_id", "y").agg(F.min("text").alias("text")), "sampled")
    rows = written(without_copies(sampled), "labelled")
    found = {r["y"]: r["n"] for r in rows.groupBy("y").agg(F.count("*").alias("n")).collect()}
    if len(found) < 2:
        return Model()
    forms = written(form_counts(rows), "forms")
    terms = chosen_terms(rated_forms(forms, found[1], found[0], evidence).collect())
    if not terms:
        return Model()
    common = common_words(forms, terms)
    x, y = text_features(rows, (terms, common))
    dropped(sampled, rows, forms)
    each = {k: counts[k] / max(1, (y == k).sum()) for k in (0, 1)}  # undoes the uneven sampling of the classes
    weight = np.where(y == 1, each[1], each[0])
    return Model(terms, common, fit(x, y, weight / weight.mean()))


def score_toxicity(docs: DataFrame, model: Model) -> DataFrame:
    """(doc_id, score, predicted) for each row."""
    rows = docs.select("doc_id", F.col("text").alias("_whole"))
    kind = rows.schema["doc_id"].dataType.simpleString()
    key = hash((tuple(model.terms), None if model.weights is None else tuple(model.weights)))

    def fn(b: pa.RecordBatch) -> pa.RecordBatch:
        m = _models.get(key)
        if m is None:
            _models.clear()
            m = _models.setdefault(key, model)
        s = [m.score(t) for t in b.column(1).to_pylist()]
        return pa.record_batch([b.column(0), pa.array(s, pa.float64()), pa.array([int(x >= 0.5) for x in s], pa.int32())], ["doc_id", "score", "predicted"])

    return per_batch(rows, fn, f"doc_id {kind}, score double, predicted int")


_models: dict[int, Model] = {}


def op7_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    got = score_toxicity(docs, learn(docs, table(spark, sf_dir, "labels")))
    return got.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", "predicted")
