"""Toxicity: misspelled lexicon terms by a Levenshtein automaton over the lexicon's trie, weighed by their context.

The lexicon holds common insults and terms induced from the training rows: words and word beginnings whose smoothed
log-odds of label 1 stand out. Every term carries that log-odds as its weight, so a language without any listed insult is
learnt as well. The automaton of the whole lexicon is the product of its trie and the edit counters: a state is a set of
(trie node, edits so far), determinised lazily, so a word costs one table look-up for each letter until no term is within
reach. Around each hit a window of words tells abuse from quotation (quote marks, reporting words) and finds address to a
person. The weights and counts are the features of a logistic model; in fitting it, a row's own label is taken out of the
counts behind its weights. Both are learnt from a bounded sample of labelled rows, one row of each class of near copies;
every text is then scored whole in one pass.

Defined results: null and empty texts have no hits and get the model's score for that; without both labels in the
training rows a documented default model and the listed insults alone are used; a document labelled more than once is
toxic if any label says so; repeated rows give repeated rows; other columns are ignored.
"""

from __future__ import annotations

import re
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import broadcast_if_small, crc_bucket, cut_lineage, table

# fixed values: common insults
LEXICON = """
idiot moron stupid imbecile dumbass clown loser trash scum garbage pathetic worthless disgusting filthy vermin
scumbag lowlife retard degenerate dimwit halfwit brainless bastard bitch asshole shithead dickhead fuck fucker fucking
bullshit motherfucker whore slut cunt wanker twat jackass coward parasite subhuman
trottel dummkopf schwachkopf vollidiot arschloch abschaum drecksau mistkerl schlampe hurensohn wichser
connard connasse salope imbécile abruti crétin ordure minable pourriture enculé
imbécil estúpido gilipollas cabrón pendejo basura escoria maricón desgraciado
""".split()
# fixed values: words that report speech, and words that address a person
REPORTING = frozenset("said says called calls word term quote quoted wrote writes sagte nannte wort dit appelé mot dijo llamó palabra".split())
ADDRESS = frozenset("you your yours youre u ur du dein dich ihr tu vous ton toi te vosotros usted eres".split())
QUOTES = frozenset("\"“”„«»")
FEATURES = ["exact", "fuzzy", "quoted", "strongest", "stem", "density", "address"]
#: Bias and weights used where the labels can't teach any.
DEFAULT = [-3.0, 2.0, 0.7, -0.5, 0.7, 0.5, 0.2, 0.3]
_TOKEN = re.compile(r"\w[\w@$!*]*\w")
WINDOW, MEMO = 6, 300_000
#: Lengths of the word beginnings that may become terms, weight of an insult no training row has, largest weight.
STEMS, UNSEEN, HEAVIEST = range(4, 8), 2.0, 6.0
#: Bounds of learning: labelled rows in the sample, induced words and beginnings, entries counted before they are sent on.
MOST_ROWS, MOST_TERMS, FLUSH = 40_000, 500, 200_000


class Weigher:
    """Log-odds of a term that ``a`` toxic and ``b`` clean training rows hold, of ``n1`` and ``n0``; 0 unless it stands out.

    It stands out if rows with it are toxic more often than not, and its likelihood-ratio statistic is beyond ``least``
    (twice the logarithm of the number of terms tried, so that less than about one is due to chance).
    """

    def __init__(self, n1: int = 0, n0: int = 0, least: float = 0.0):
        self.n1, self.n0, self.least = n1, n0, least

    def statistic(self, a: int, b: int) -> float:
        n, n1, n0 = self.n1 + self.n0, self.n1, self.n0
        cells = [(a, n1, a + b), (b, n0, a + b), (n1 - a, n1, n - a - b), (n0 - b, n0, n - a - b)]
        return 2 * sum(x * np.log(x * n / (row * col)) for x, row, col in cells if x > 0)

    def __call__(self, a: int, b: int) -> float:
        if a <= b or self.statistic(a, b) < self.least:
            return 0.0
        return min(HEAVIEST, float(np.log((a + 0.5) / (b + 0.5)) + np.log((self.n0 + 1) / (self.n1 + 1))))

    def listed(self, a: int, b: int) -> float:
        """The weight of a listed insult: that of one not seen stands for two toxic rows more."""
        return UNSEEN if a + b == 0 else max(0.0, min(HEAVIEST, float(np.log((a + 2) / (b + 0.5)))))

    def three(self, a: int, b: int, listed: bool) -> tuple[float, float, float]:
        """The weight, and those without one clean row and without one toxic row."""
        f = self.listed if listed else self
        return f(a, b), f(a, max(b - 1, 0)), f(max(a - 1, 0), b)


class FuzzyLexicon:
    """Terms within their allowed number of edits: none below 5 letters, 1 below 9, 2 from 9.

    ``terms`` and ``stems`` map to the three weights of ``Weigher.three``; of plain terms all three are ``UNSEEN``.
    """

    def __init__(self, terms, stems=None):
        self.terms = dict(terms) if isinstance(terms, dict) else dict.fromkeys(terms, (UNSEEN,) * 3)
        self.stems = stems or {}
        self.next: list[dict[str, int]] = [{}]
        self.ends: list[int] = [-1]  # edits allowed for the term that ends here
        self.term: list[str] = [""]  # that term
        self.room: list[int] = [0]  # the most that any term below allows
        for term in sorted(self.terms):
            allowed, at = (len(term) >= 5) + (len(term) >= 9), 0
            self.room[0] = max(self.room[0], allowed)
            for c in term:
                if c not in self.next[at]:
                    self.next[at][c] = len(self.next)
                    self.next.append({})
                    self.ends.append(-1)
                    self.term.append("")
                    self.room.append(0)
                at = self.next[at][c]
                self.room[at] = max(self.room[at], allowed)
            self.ends[at], self.term[at] = allowed, term
        self.states: dict[frozenset, int] = {}
        self.sets: list[frozenset] = []
        self.best: list[tuple[int, float, str]] = []
        self.moves: list[dict[str, int]] = []
        self.start = self._state({0: 0})
        self.memo: dict[str, tuple[int, str]] = {}

    def _state(self, edits: dict[int, int]) -> int:
        """The number of the state; -1 is the dead one. Skipping letters of terms is closed over here."""
        todo = list(edits)
        while todo:
            node = todo.pop()
            for child in self.next[node].values():
                if edits[node] + 1 <= self.room[child] and edits[node] + 1 < edits.get(child, 99):
                    edits[child] = edits[node] + 1
                    todo.append(child)
        key = frozenset(edits.items())
        if not key:
            return -1
        if key not in self.states:
            self.states[key] = len(self.sets)
            self.sets.append(key)
            self.moves.append({})
            self.best.append(min(((e, -self.terms[self.term[n]][0], self.term[n]) for n, e in key if 0 <= e <= self.ends[n]), default=(9, 0.0, "")))
        return self.states[key]

    def _move(self, state: int, c: str) -> int:
        after: dict[int, int] = {}
        for node, e in self.sets[state]:
            options = [(child, e + (letter != c)) for letter, child in self.next[node].items()]
            for n, cost in [*options, (node, e + 1)]:
                if cost <= self.room[n] and cost < after.get(n, 99):
                    after[n] = cost
        to = self.moves[state][c] = self._state(after)
        return to

    def edits(self, word: str) -> int:
        """Fewest edits to a term that allows as many; 9 if there is none."""
        return self.find(word)[0]

    def stem(self, word: str) -> str:
        """The longest beginning of the word that is a known one and not all of it."""
        for k in reversed(STEMS):
            if k < len(word) and word[:k] in self.stems:
                return word[:k]
        return ""

    def find(self, word: str) -> tuple[int, str]:
        """Fewest edits and the heaviest term at that distance; 8 and a known beginning; or 9 and nothing."""
        if (found := self.memo.get(word)) is not None:
            return found
        state, moves = self.start, self.moves
        for c in word:
            to = moves[state].get(c)
            state = self._move(state, c) if to is None else to
            if state < 0:
                break
        best = (9, 0.0, "") if state < 0 else self.best[state]
        found = best[0], best[2]
        if found[0] and self.stems and (stem := self.stem(word)):
            found = 8, stem
        if len(self.memo) >= MEMO:
            self.memo.clear()
        self.memo[word] = found
        return found


def features(text: str, lexicon: FuzzyLexicon, label: int | None = None) -> list[float]:
    """One number for each of FEATURES. With a label, the row's own part in the weights of its terms is taken out."""
    low = text.lower()
    words = _TOKEN.findall(low)
    if not any(lexicon.find(w)[0] < 9 for w in set(words)):
        return [0.0] * len(FEATURES)
    spans = [m.span() for m in _TOKEN.finditer(low)]
    own = 0 if label is None else 1 + (label > 0)
    exact = fuzzy = quoted = stem = hits = address = 0
    strongest = 0.0
    for i, w in enumerate(words):
        e, term = lexicon.find(w)
        if e == 9:
            continue
        weight = lexicon.stems[term][own] if e == 8 else lexicon.terms[term][own if e == 0 else 0]
        if weight <= 0:
            continue
        around = words[max(0, i - WINDOW) : i + WINDOW + 1]
        before = low[max(spans[i][0] - 60, low.rfind("\n", 0, spans[i][0]) + 1) : spans[i][0]]
        after = low[spans[i][1] : spans[i][1] + 60].split("\n")[0]
        marked = sum(c in QUOTES for c in before) % 2 == 1 and any(c in QUOTES for c in after)
        if marked or any(x in REPORTING for x in words[max(0, i - 3) : i]):
            quoted += weight
        elif e == 8:
            stem += weight
        elif e:
            fuzzy += weight
        else:
            exact += weight
            hits += 1
            strongest = max(strongest, weight)
        address += any(x in ADDRESS for x in around)
    log = np.log1p
    return [float(log(exact)), float(log(fuzzy)), float(log(quoted)), strongest, float(log(stem)), min(10.0, 100.0 * hits / max(20, len(words))), float(log(address))]


def fit(x: np.ndarray, y: np.ndarray, ridge: float = 1.0) -> np.ndarray:
    """Bias and weights of a logistic model, by Newton steps."""
    x = np.hstack([np.ones((len(x), 1)), x])
    w, penalty = np.zeros(x.shape[1]), ridge * np.eye(x.shape[1])
    penalty[0, 0] = 1e-6
    for _ in range(25):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        step = np.linalg.solve(x.T @ (x * (p * (1 - p) + 1e-9)[:, None]) + penalty, x.T @ (y - p) - penalty @ w)
        w += step
        if np.abs(step).max() < 1e-8:
            break
    return w


def evidence(docs: DataFrame, lexicon=LEXICON, stems=None, columns=(), label: str | None = None) -> DataFrame:
    """The features of each row beside doc_id and the named columns; ``label`` names the column of its own label."""
    keep = docs.select("doc_id", *columns, "text", *([label] if label else []))
    names = [c for c in keep.columns if c != "text"]
    schema = T.StructType([keep.schema[c] for c in names] + [T.StructField(f, T.DoubleType()) for f in FEATURES])

    def run(batches):
        automaton = FuzzyLexicon(lexicon, stems)
        for batch in batches:
            texts = batch.column("text").to_pylist()
            labels = batch.column(label).to_pylist() if label else [None] * len(texts)
            rows = np.array([features(t or "", automaton, y) for t, y in zip(texts, labels, strict=True)]).reshape(-1, len(FEATURES))
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in names), *(pa.array(rows[:, i]) for i in range(len(FEATURES)))], names=[*names, *FEATURES])

    return keep.mapInArrow(run, schema)


def sketch(text: str) -> int:
    """The least hash of the text's 3-word shingles: near copies mostly share it, other texts hardly ever."""
    words = text.lower().split()
    if len(words) < 3:
        return zlib.crc32(" ".join(words).encode())
    return min(zlib.crc32(" ".join(words[i : i + 3]).encode()) for i in range(len(words) - 2))


def sample(docs: DataFrame, labels: DataFrame, most: int = MOST_ROWS) -> DataFrame:
    """doc_id, text and toxic of at most about ``most`` labelled rows, chosen by a hash of the id, one of each sketch.

    The keys of the chosen rows (28 bytes each) are broadcast; rows repeated with id and text all come.
    """
    marked = labels.where(F.col("toxic").isNotNull()).groupBy("doc_id").agg((F.max("toxic") > 0).cast("int").alias("toxic"))
    n = marked.count()
    marked = marked.where(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 30)) < min(1.0, most / max(n, 1)) * (1 << 30))
    texts = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    rows = texts.join(broadcast_if_small(marked, min(n, most), most), "doc_id").withColumn("th", F.xxhash64("text"))
    schema = T.StructType([*(f for f in rows.schema if f.name != "text"), T.StructField("sk", T.LongType())])

    def sketched(batches):
        for batch in batches:
            sk = pa.array([sketch(t) for t in batch.column("text").to_pylist()], pa.int64())
            yield pa.RecordBatch.from_arrays([*(batch.column(f.name) for f in schema[:-1]), sk], names=schema.names)

    chosen = rows.mapInArrow(sketched, schema).groupBy("sk").agg(F.min(F.struct("doc_id", "th", "toxic")).alias("r")).select("r.*")
    chosen = cut_lineage(chosen)
    return texts.withColumn("th", F.xxhash64("text")).join(broadcast_if_small(chosen, chosen.count(), 4 * most), ["doc_id", "th"]).drop("th")


def induce(rows: DataFrame, listed=LEXICON, most: int = MOST_TERMS) -> tuple[dict, dict]:
    """Weights of words and of word beginnings from the rows of ``sample``: the listed insults and ``most`` of either kind.

    Beginnings are told apart from words by a star. Of those that begin alike the one that stands out most is kept.
    """

    def count(batches):
        def sent():
            names = list(seen[0].keys() | seen[1].keys())
            out = pa.RecordBatch.from_arrays([pa.array(names, pa.string()), *(pa.array([seen[y][t] for t in names], pa.int64()) for y in (1, 0))], names=["term", "a", "b"])
            seen[0].clear(), seen[1].clear()
            return out

        seen = Counter(), Counter()
        for batch in batches:
            for text, toxic in zip(batch.column("text").to_pylist(), batch.column("toxic").to_pylist(), strict=True):
                words = set(_TOKEN.findall(text.lower()))
                seen[toxic].update(words | {w[:k] + "*" for w in words for k in STEMS if k < len(w)})
                seen[toxic][""] += 1
                if len(seen[0]) + len(seen[1]) > FLUSH:
                    yield sent()
        yield sent()

    sums = rows.select("text", "toxic").mapInArrow(count, "term string, a long, b long").groupBy("term").agg(F.sum("a").alias("a"), F.sum("b").alias("b"))
    sums = cut_lineage(sums.where((F.col("a") + F.col("b") >= 3) | F.col("term").isin("", *listed)))
    total = sums.where("term = ''").first()
    if total is None or min(total["a"], total["b"]) == 0:
        return dict.fromkeys(listed, (UNSEEN,) * 3), {}
    weigh = Weigher(total["a"], total["b"], 2 * float(np.log(max(2, sums.count()))))
    n1, n0 = float(weigh.n1), float(weigh.n0)
    a, b, n = F.col("a"), F.col("b"), F.lit(n1 + n0)
    part = lambda x, row, col: F.when(x > 0, x * F.log(x * n / (F.lit(row) * col))).otherwise(F.lit(0.0))
    g2 = 2 * (part(a, n1, a + b) + part(b, n0, a + b) + part(n1 - a, n1, n - a - b) + part(n0 - b, n0, n - a - b))
    good = sums.where((a > b) & (F.col("term") != "")).withColumn("g2", g2).where(F.col("g2") >= weigh.least)
    star = F.col("term").endswith("*") & (F.length("term") > 4)
    order = [F.desc("g2"), F.desc(F.length("term")), F.asc("term")]
    words = {r["term"]: weigh.three(r["a"], r["b"], False) for r in good.where(~star).orderBy(*order).limit(most).collect()}
    seen = {r["term"]: (r["a"], r["b"]) for r in sums.where(F.col("term").isin(*listed)).collect()}
    words |= {t: max(words.get(t, (0.0,) * 3), weigh.three(*seen.get(t, (0, 0)), True)) for t in listed}
    stems: dict[str, tuple[float, float, float]] = {}
    for r in good.where(star).orderBy(*order).limit(most).collect():
        t = r["term"][:-1]
        if not any(t.startswith(s) or s.startswith(t) for s in stems):
            stems[t] = weigh.three(r["a"], r["b"], False)
    return words, stems


def learn(rows: DataFrame, words: dict, stems: dict) -> list[float]:
    """Bias and weights of the logistic model from the rows of ``sample`` (a bounded number)."""
    found = evidence(rows, words, stems, label="toxic").select(*FEATURES, F.col("toxic").cast("double")).toArrow()
    x, y = np.column_stack([found[f].to_numpy() for f in FEATURES]), found["toxic"].to_numpy()
    if len(y) == 0 or y.min() == y.max():
        return list(DEFAULT)
    order = np.lexsort([*x.T, y])  # sums in one order, so one result
    return fit(x[order], y[order]).tolist()


def score(docs: DataFrame, labels: DataFrame, cut: float = 0.7) -> DataFrame:
    """doc_id, held_out, score and predicted (score >= cut) for each row of docs, and th, the hash of its text."""
    fold = F.coalesce(crc_bucket(F.col("doc_id"), 3), F.lit(0))
    rows = sample(docs.where(fold != 1), labels.where(fold != 1))
    words, stems = induce(rows)
    w = learn(rows, words, stems)
    z = F.lit(w[0])
    for f, x in zip(FEATURES, w[1:], strict=True):
        z = z + F.col(f) * F.lit(x)
    found = evidence(docs, words, stems, [F.xxhash64("text").alias("th")]).withColumn("held_out", fold == 1)
    out = found.select("doc_id", "th", "held_out", F.round(1 / (1 + F.exp(-z)), 9).alias("score"))
    return cut_lineage(out.withColumn("predicted", (F.col("score") >= cut).cast("int")))


def op6_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")).drop("th")
