"""Operator 3: toxicity by Levenshtein automata over a lexicon trie.

The lexicon is learned: word stems that are far commoner in toxic than in other
training documents. Its trie is intersected with the automaton of words within
one edit; the product is made deterministic as it is walked, so a word costs a
table look-up for each letter. Every hit has the precision of its stem in
training, exact or misspelled; its window of words decides whether it is quoted
(paired quotation marks around it), which lowers it, the more so if other hits
stand beside it. A document's score joins its different
hits as independent evidence.
"""

from __future__ import annotations

import heapq
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from tandem.llm.common import held_out, table
from tandem.sources.scratch import Scratch

#: Training rows of each label, at most, by the MD5 of their id. This bound on the
#: sample is the only one: every stem that qualifies is weighed.
PER_LABEL = 4000
SHORTEST, LONGEST = 4, 12
#: A stem is in at least this many toxic training rows, at this many times the rate of others.
LEAST_ROWS = 5
LEAST_LIFT = 20.0
#: What a stem must add: this share of the toxic training rows (LEAST_ROWS at
#: least), where a row that has k stems already counts COVERED ** k. So the words
#: of a toxic text's copies, explained by other stems, don't enter the lexicon.
LEAST_SHARE = 0.004
COVERED = 0.5
LEAST_PRECISION = 0.3
#: Stems from this length on also match with one edit. Before there is evidence, a
#: misspelling has this share of the stem's precision.
FUZZY_LENGTH = 5
FUZZY_PRIOR = 0.8
WINDOW = 6
QUOTED = 0.25
THRESHOLD = 0.7
_LEET = str.maketrans("013457@$!|", "oieastasil")
_OPENERS = "\"'“”„«»‘’`"
_EDGE = "".join(map(chr, [*range(33, 48), *range(58, 65), *range(91, 97), *range(123, 127)])) + "“”„«»‘’…–—¡¿"
_KNOWN = 300_000


def tidy(token: str) -> str:
    """A token without punctuation at its ends, figures for letters undone."""
    word = token.strip(_EDGE)
    if not word.isalpha() and any(c.isalpha() for c in word):
        word = (word if not word.endswith(("!", "|")) else word[:-1]).translate(_LEET)
    return word


@dataclass
class Trie:
    """Nodes as maps; `stem` marks where a stem ends."""

    children: list[dict[str, int]] = field(default_factory=lambda: [{}])
    stem: dict[int, int] = field(default_factory=dict)

    def add(self, word: str, index: int) -> None:
        node = 0
        for c in word:
            following = self.children[node].get(c)
            if following is None:
                following = len(self.children)
                self.children.append({})
                self.children[node][c] = following
            node = following
        self.stem[node] = index


class Automaton:
    """The trie intersected with the automaton of at most one edit. States are
    sets of (node, edits), made when first reached; `match` gives the stem and
    the edits of the best match of a word's beginning."""

    def __init__(self, stems: list[str], edits: list[int], whole: list[bool]):
        self.trie = Trie()
        self.edits, self.whole = edits, whole
        for k, s in enumerate(stems):
            self.trie.add(s, k)
        self.states: dict[frozenset, int] = {}
        self.sets: list[frozenset] = []
        self.found: list[dict[int, int]] = []
        self.next: list[dict[str, int]] = []
        self.start = self._state(frozenset([(0, 0)]))

    def _close(self, pairs: set[tuple[int, int]]) -> frozenset:
        """Adds what skipping a letter of the stem reaches."""
        for node, e in list(pairs):
            if e == 0:
                pairs.update((child, 1) for child in self.trie.children[node].values())
        least: dict[int, int] = {}
        for node, e in pairs:
            least[node] = min(e, least.get(node, 2))
        return frozenset(least.items())

    def _state(self, pairs: frozenset) -> int:
        closed = self._close(set(pairs))
        known = self.states.get(closed)
        if known is None:
            known = self.states[closed] = len(self.sets)
            self.sets.append(closed)
            hits = {self.trie.stem[node]: e for node, e in closed if node in self.trie.stem}
            self.found.append({k: e for k, e in hits.items() if e <= self.edits[k]})
            self.next.append({})
        return known

    def _step(self, state: int, c: str) -> int:
        pairs: set[tuple[int, int]] = set()
        for node, e in self.sets[state]:
            child = self.trie.children[node].get(c)
            if child is not None:
                pairs.add((child, e))
            if e == 0:
                pairs.add((node, 1))
                pairs.update((other, 1) for other in self.trie.children[node].values())
        following = self._state(frozenset(pairs)) if pairs else -1
        self.next[state][c] = following
        return following

    def match(self, word: str) -> tuple[int, int] | None:
        state, best = self.start, None
        for at, c in enumerate(word):
            following = self.next[state].get(c)
            state = self._step(state, c) if following is None else following
            if state < 0:
                break
            rest = len(word) - at - 1
            for k, e in self.found[state].items():
                if (not self.whole[k] or rest <= 2) and (best is None or (e, k) < (best[1], best[0])):
                    best = (k, e)
        return best


@dataclass
class Lexicon:
    stems: list[str]
    whole: list[bool]
    exact: list[float]
    fuzzy: list[float]

    def automaton(self) -> Automaton:
        return Automaton(self.stems, [1 if p > 0 else 0 for p in self.fuzzy], self.whole)


def _keys(text: str) -> set[str]:
    words = {tidy(t) for t in set(text.lower().split())}
    keys = {w[:n] for w in words for n in range(SHORTEST, min(len(w), LONGEST) + 1)}
    return keys | {w[:LONGEST] + "$" for w in words if len(w) >= SHORTEST}


def _counts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        tally: tuple[Counter, Counter] = (Counter(), Counter())
        rows = [0, 0]
        for text, toxic in zip(batch.column(0), batch.column(1).to_pylist(), strict=True):
            tally[toxic].update(_keys(text.as_py() or ""))
            rows[toxic] += 1
        keys = list(tally[0].keys() | tally[1].keys())
        yield pa.RecordBatch.from_arrays([pa.array([*keys, ""], pa.string()), pa.array([*(tally[1][k] for k in keys), rows[1]], pa.int64()), pa.array([*(tally[0][k] for k in keys), rows[0]], pa.int64())], names=["key", "toxic", "clean"])


def choose_stems(found: dict[str, tuple[int, int]]) -> list[tuple[str, bool, int, int]]:
    """(stem, whole word, toxic rows, clean rows): the shortest stems that
    qualify, each grown while one longer stem has nearly all its rows."""
    chosen = []
    following: dict[str, list[str]] = {}
    for k in found:
        if not k.endswith("$"):
            following.setdefault(k[:-1], []).append(k)
    for key in sorted(k for k in found if not k.endswith("$")):
        if any(key[:n] in found for n in range(SHORTEST, len(key))):
            continue
        while True:
            longer = [k for k in following.get(key, ()) if found[k][0] >= 0.9 * found[key][0]]
            if not longer:
                break
            key = min(longer)
        whole = found.get(key + "$", (0, 0))[0] >= 0.7 * found[key][0]
        chosen.append((key, whole, *found[key]))
    return chosen


def _stem_rows(stems: list[str]):
    place = {s: k for k, s in enumerate(stems)}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for text in batch.column(0):
                words = {tidy(t) for t in set((text.as_py() or "").lower().split())}
                rows.append(sorted({place[w[:n]] for w in words for n in range(SHORTEST, min(len(w), LONGEST) + 1) if w[:n] in place}))
            yield pa.RecordBatch.from_arrays([batch.column(1), pa.array(rows, pa.list_(pa.int32()))], names=["toxic", "stems"])

    return run


def cover(rows: list[tuple[int, list[int]]], n_toxic: int, odds: float) -> list[int]:
    """Greedy choice of stems by what each adds to those chosen. odds: of all
    labelled rows, clean ones for each in the sample, over the same for toxic."""
    holds: dict[int, list[int]] = {}
    clean: Counter = Counter()
    for k, (toxic, stems) in enumerate(rows):
        for s in stems:
            if toxic:
                holds.setdefault(s, []).append(k)
            else:
                clean[s] += 1
    left = {s for s, ks in holds.items() if len(ks) >= LEAST_PRECISION * (len(ks) + odds * clean[s])}
    weight = [1.0] * len(rows)
    least = max(LEAST_ROWS, LEAST_SHARE * n_toxic)
    chosen = []
    gains = [(-float(len(holds[s])), s) for s in left]
    heapq.heapify(gains)
    while gains:
        # gains only fall, so an old gain bounds the new one
        gain, best = gains[0]
        if -gain < least:
            break
        fresh = sum(weight[k] for k in holds[best])
        if fresh < -gain:
            heapq.heapreplace(gains, (-fresh, best))
            continue
        chosen.append(best)
        heapq.heappop(gains)
        for k in holds[best]:
            weight[k] *= COVERED
    return chosen


def _fuzzy_counts(lexicon: Lexicon):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        automaton = lexicon.automaton()
        for batch in batches:
            tally: tuple[Counter, Counter] = (Counter(), Counter())
            for text, toxic in zip(batch.column(0), batch.column(1).to_pylist(), strict=True):
                hits = [automaton.match(w) for w in {tidy(t) for t in set((text.as_py() or "").lower().split())}]
                tally[toxic].update({h[0] for h in hits if h and h[1]})
            keys = list(tally[0].keys() | tally[1].keys())
            yield pa.RecordBatch.from_arrays([pa.array(keys, pa.int32()), pa.array([tally[1][k] for k in keys], pa.int64()), pa.array([tally[0][k] for k in keys], pa.int64())], names=["key", "toxic", "clean"])

    return run


def labelled(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """(doc_id, toxic) of the ids that may teach: not held out, with a document
    and a label of 0 or 1. An id that is labelled twice is toxic if either says so."""
    known = labels.filter(F.col("toxic").isin(0, 1) & F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id"))).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    return known.join(docs.select("doc_id"), "doc_id", "left_semi")


def training_rows(docs: DataFrame, labels: DataFrame, per_label: int = PER_LABEL) -> DataFrame:
    """(text, toxic) of at most per_label ids of each label."""
    order = W.partitionBy("toxic").orderBy(F.md5(F.col("doc_id").cast("string").cast("binary")), "doc_id")
    chosen = labelled(docs, labels).withColumn("r", F.row_number().over(order)).filter(F.col("r") <= per_label).drop("r")
    return docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id").select("text", F.col("toxic").cast("int").alias("toxic"))


def learn(docs: DataFrame, labels: DataFrame, per_label: int = PER_LABEL) -> Lexicon:
    sample = Scratch(docs.sparkSession, "toxicity").keep(training_rows(docs, labels, per_label))
    schema = "key string, toxic long, clean long"
    sums = sample.mapInArrow(_counts, schema).groupBy("key").agg(F.sum("toxic").alias("toxic"), F.sum("clean").alias("clean"))
    total = sample.groupBy("toxic").agg(F.count(F.lit(1)).alias("n")).collect()
    rows = {r["toxic"]: r["n"] for r in total}
    n_toxic, n_clean = max(1, rows.get(1, 0)), max(1, rows.get(0, 0))
    whole = {r["toxic"]: r["n"] for r in labelled(docs, labels).groupBy("toxic").agg(F.count(F.lit(1)).alias("n")).collect()}
    odds = max(1.0, (whole.get(0, 0) / n_clean) / max(1e-9, whole.get(1, 0) / n_toxic))
    lift = (F.col("toxic") / n_toxic) / ((F.col("clean") + 0.5) / n_clean)
    found = {r["key"]: (r["toxic"], r["clean"]) for r in sums.filter((F.col("key") != "") & (F.col("toxic") >= LEAST_ROWS) & (lift >= LEAST_LIFT)).collect()}
    chosen = sorted(choose_stems(found), key=lambda c: (-c[2], c[0]))
    if chosen:
        rows = sample.mapInArrow(_stem_rows([c[0] for c in chosen]), "toxic int, stems array<int>").filter("size(stems) > 0").collect()
        chosen = [chosen[k] for k in cover(sorted((r["toxic"], list(r["stems"])) for r in rows), n_toxic, odds)]

    def precision(toxic: float, clean: float) -> float:
        # one standard deviation more clean rows than were seen
        return min(0.99, (toxic + 0.5) / (toxic + odds * (clean + clean**0.5) + 1.0))

    exact = [precision(c[2], c[3]) for c in chosen]
    lexicon = Lexicon([c[0] for c in chosen], [c[1] for c in chosen], exact, [FUZZY_PRIOR * p if len(c[0]) >= FUZZY_LENGTH else 0.0 for c, p in zip(chosen, exact, strict=True)])
    if not chosen:
        return lexicon
    near = sample.mapInArrow(_fuzzy_counts(lexicon), "key int, toxic long, clean long").groupBy("key").agg(F.sum("toxic").alias("toxic"), F.sum("clean").alias("clean")).collect()
    for r in near:
        # a misspelling is as good as its record, begun with two imagined rows
        prior = lexicon.fuzzy[r["key"]]
        lexicon.fuzzy[r["key"]] = (r["toxic"] + 2 * prior) / (r["toxic"] + odds * r["clean"] + 2)
    return lexicon


class Scorer:
    def __init__(self, lexicon: Lexicon):
        self.lexicon, self.automaton = lexicon, lexicon.automaton()
        self.clean: set[str] = set()
        self.hits: dict[str, float] = {}

    def _learn(self, tokens: set[str]) -> None:
        if len(self.clean) > _KNOWN:
            self.clean.clear()
        for token in tokens:
            hit = self.automaton.match(tidy(token))
            if hit is None:
                self.clean.add(token)
            else:
                self.hits[token] = (self.lexicon.fuzzy if hit[1] else self.lexicon.exact)[hit[0]]
        if len(self.hits) > _KNOWN:
            self.hits = {t: self.hits[t] for t in tokens if t in self.hits}

    def __call__(self, text: str) -> tuple[float, int, int]:
        """Score, hits and quoted hits of a text."""
        if not self.lexicon.stems or not text:
            return 0.0, 0, 0
        words = text.lower().split()
        distinct = set(words)
        fresh = distinct - self.clean - self.hits.keys()
        if fresh:
            self._learn(fresh)
        marked = distinct & self.hits.keys()
        if not marked:
            return 0.0, 0, 0
        places = [k for k, w in enumerate(words) if w in marked]
        best: dict[str, float] = {}
        quoted = 0
        for n, k in enumerate(places):
            p = self.hits[words[k]]
            near = sum(1 for j in (n - 1, n + 1) if 0 <= j < len(places) and abs(places[j] - k) <= WINDOW)
            if self._is_quoted(words, k):
                quoted += 1
                p *= QUOTED / (1 + near)
            word = tidy(words[k])  # a repeated word is no further evidence
            best[word] = max(p, best.get(word, 0.0))
        innocent = 1.0
        for p in best.values():
            innocent *= 1 - p
        return 1 - innocent, len(places), quoted

    @staticmethod
    def _is_quoted(words: list[str], k: int) -> bool:
        """An opening mark at or before the word, a closing one at or after it,
        within the window, and none that ends the quotation in between."""
        opened = closed = False
        for j in range(k, max(-1, k - WINDOW - 1), -1):
            w = words[j]
            if j < k and w.rstrip(".,;:!?")[-1:] in _OPENERS and w[-1:] != "":
                break
            if w[:1] in _OPENERS:
                opened = True
                break
        for j in range(k, min(len(words), k + WINDOW + 1)):
            w = words[j]
            if j > k and w[:1] in _OPENERS:
                break
            if w.rstrip(".,;:!?")[-1:] in _OPENERS and w.rstrip(".,;:!?") != "":
                closed = True
                break
        return opened and closed


def score(docs: DataFrame, lexicon: Lexicon, threshold: float = THRESHOLD) -> DataFrame:
    """doc_id, held_out, score, predicted, hits, quoted of every row. A null or
    empty text scores 0, as does every text if nothing was learned; a null id stays
    null and is not held out; repeated rows stay, with equal results; other columns
    are ignored; an empty table gives no rows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scorer = Scorer(lexicon)
        for batch in batches:
            found = [scorer(t.as_py() or "") for t in batch.column(2)]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), batch.column(1), pa.array([f[0] for f in found], pa.float64()), pa.array([int(f[0] >= threshold) for f in found], pa.int32()), pa.array([f[1] for f in found], pa.int64()), pa.array([f[2] for f in found], pa.int64())],
                names=["doc_id", "held_out", "score", "predicted", "hits", "quoted"],
            )

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "text")
    return rows.mapInArrow(run, "doc_id long, held_out boolean, score double, predicted int, hits long, quoted long")


def op3_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return score(docs, learn(docs, table(spark, sf_dir, "labels")))


