"""Toxicity: fuzzy lexicon matching scored by context."""

from __future__ import annotations

import math
from collections import Counter, defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from structsim.llm.text import gram_hashes, mix, release

#: Labelled rows that the lexicon and the classifier are fitted on, at most.
TRAIN_ROWS = 12_000
#: Words on either side of a match that its context score looks at.
WINDOW = 6
#: Words whose matches, and automaton states, that a task remembers.
MEMO = 150_000
#: What a match is worth that stands in quotation marks, or beside a word that reports speech,
#: and what addressing someone adds.
MARKED, REPORTED, ADDRESSED = 0.15, 0.6, 0.25
#: One exact use of a term comes with so many misspelled ones, and each edit takes this part of a term's weight.
MISSPELLED, EDIT = 0.05, 0.1
#: Part of the terms that may be there by chance.
CHANCE = 0.01
_ODD = mix(np.arange(1, 4, dtype=np.uint64)) | np.uint64(1)
#: Fixed lists: words that report or quote, and words that address someone.
REPORTING = frozenset("said says quote quoted quotes called word words term terms wrote written reads sagte wort zitat dit mot cita dijo palabra".split())
ADDRESSING = frozenset("you your you're youre u du dich dein ihr tu toi vous ton usted te eres".split())
_QUOTES = "\"'“”‘’«»„‹›`"
_EDGE = _QUOTES + ".,;:!?()[]{}<>*%$&#|~^+=_-/\\…¡¿"


def edits_allowed(term: str) -> int:
    """Terms of 4 letters or more allow one edit, from 8 letters two, shorter ones none."""
    return 2 if len(term) >= 8 else 1 if len(term) >= 4 else 0


class FuzzyLexicon:
    """Levenshtein automata of all terms at once, intersected with the trie of the terms.

    A state is the set of (trie node, edits so far) that some alignment can be in; the
    deterministic automaton over these sets is built as words need it, and begun anew when it has
    grown to MEMO states or steps.  A stem matches every word that begins with it, without edits.
    """

    def __init__(self, terms: list[str], stems: list[str]):
        self.edges: list[dict[str, int]] = [{}]
        self.final: dict[int, str] = {}
        self.reach: list[int] = [0]
        self.stems: dict[int, str] = {}
        for word in terms:
            self.final[self._path(word, edits_allowed(word))] = word
        for word in stems:
            self.stems[self._path(word, 0)] = word
        self._begin()

    def _begin(self) -> None:
        self.step: dict[tuple[int, str], int] = {}
        self.states: list[frozenset] = []
        self.number: dict[frozenset, int] = {}
        self.accepts: list[tuple[int, str] | None] = []
        self.memo: dict[str, tuple[int, str] | None] = {}
        self.start = self._state({(0, 0)})

    def _path(self, word: str, edits: int) -> int:
        node = 0
        self.reach[0] = max(self.reach[0], edits)
        for c in word:
            if c not in self.edges[node]:
                self.edges[node][c] = len(self.edges)
                self.edges.append({})
                self.reach.append(0)
            node = self.edges[node][c]
            self.reach[node] = max(self.reach[node], edits)
        return node

    def _state(self, items: set) -> int:
        todo, best = list(items), {}
        stem = min((self.stems[n] for n, e in items if n in self.stems and e == 0), default=None)
        while todo and stem is None:  # deleting a term's letter moves on without reading
            node, e = todo.pop()
            if e <= self.reach[node] and e < best.get(node, 9):
                best[node] = e
                todo += [(n, e + 1) for n in self.edges[node].values()]
        key = frozenset([(-1, stem)]) if stem is not None else frozenset(best.items())
        if key not in self.number:
            self.number[key] = len(self.states)
            self.states.append(key)
            ends = [(e, self.final[node]) for node, e in best.items() if node in self.final and e <= edits_allowed(self.final[node])]
            self.accepts.append((3, stem) if stem is not None else min(ends, default=None))
        return self.number[key]

    def _after(self, state: int, c: str) -> int:
        items = set()
        for node, e in self.states[state]:
            if c in self.edges[node]:
                items.add((self.edges[node][c], e))
            items.add((node, e + 1))
            items.update((n, e + 1) for n in self.edges[node].values())
        return self._state(items)

    def match(self, word: str) -> tuple[int, str] | None:
        """(edits, term) of the nearest term, (3, stem) if a stem matches, None if nothing does."""
        if word in self.memo:
            return self.memo[word]
        if max(len(self.states), len(self.step), len(self.memo)) >= MEMO:
            self._begin()
        state = self.start
        for c in word.strip(_EDGE):
            after = self.step.get((state, c))
            if after is None:
                after = self.step[state, c] = self._after(state, c)
            state = after
            if not self.states[state] or (self.accepts[state] or (0,))[0] == 3:
                break
        self.memo[word] = self.accepts[state]
        return self.accepts[state]

    def find(self, word: str) -> int:
        """Edits of the nearest term (0 to 2), 3 if a stem matches, -1 if nothing does."""
        got = self.match(word)
        return -1 if got is None else got[0]


class Training:
    """Labelled texts as numbers of words: equal texts once, and the different words of each group of copies.

    words: all different words, without marks at their edges; counts: in how many groups of clean and of
    toxic texts each is.  A text that is both clean and toxic is toxic.
    """

    def __init__(self, texts: list[str], toxic: list[int]):
        different: tuple[set, set] = (set(), set())
        for text, y in zip(texts, toxic):
            if text:
                different[y].add(text)
        different[0].difference_update(different[1])
        raw: dict[str, int] = {}
        number: dict[str, int] = {}

        def ids(text: str) -> np.ndarray:
            out = []
            for w in text.lower().split():
                k = raw.get(w)
                if k is None:
                    bare = w.strip(_EDGE)
                    k = raw[w] = number.setdefault(bare, len(number)) if bare else -1
                out.append(k)
            got = np.array(out, np.int32)
            return got[got >= 0]

        self.texts = [sorted(x) for x in different]
        self.own: list[list[np.ndarray]] = [[], []]  # the words of each text
        groups: list[list[np.ndarray]] = [[], []]
        for y, part in enumerate(self.texts):
            members: dict[int, list[np.ndarray]] = defaultdict(list)
            for i, found in self._grouped(ids, part, self.own[y]):
                members[found].append(self.own[y][i])
            groups[y] = [np.unique(np.concatenate(members[k])) for k in sorted(members)]
        self.words = list(number)
        self.n = [len(x) for x in groups]
        self.counts = [np.bincount(np.concatenate([np.zeros(0, np.int64), *x]), minlength=len(number)) for x in groups]
        self.groups = groups
        raw.clear()

    @staticmethod
    def _grouped(ids, texts: list[str], own: list[np.ndarray]) -> list[tuple[int, int]]:
        """(text, group): texts are copies if two of the three smallest hashes of three words in a row agree."""
        root: dict[int, int] = {}
        seen: dict[tuple, int] = {}

        def find(i: int) -> int:
            while root.setdefault(i, i) != i:
                i = root[i]
            return i

        for i, text in enumerate(texts):
            row = ids(text)
            own.append(np.unique(row))
            h = mix(row.astype(np.uint64) + np.uint64(1))
            grams = gram_hashes(h, 3) if len(h) >= 3 else h
            low = [int(mix(grams * odd).min()) for odd in _ODD] if len(grams) else [i] * 3
            for key in ((0, low[1], low[2]), (1, low[0], low[2]), (2, low[0], low[1])):
                root[find(i)] = find(seen.setdefault(key, i))
        return [(i, find(i)) for i in range(len(texts))]


def learn_lexicon(texts: list[str], toxic: list[int]) -> tuple[list[str], list[str]]:
    """Terms and stems that toxic texts have and clean ones do not.  Copies and near copies count once."""
    return _lexicon(Training(texts, toxic))


def _lexicon(t: Training) -> tuple[list[str], list[str]]:
    """A word is a term if so many of the texts that have it would seldom be toxic by chance, given how many
    words are tried.  A stem is the beginning of five different words or more."""
    clean, bad = t.counts
    n = t.n
    least, rate, share = max(3, 0.004 * n[1]), (n[0] + 1) / (n[1] + 1), (n[1] + 1) / (n[0] + n[1] + 2)
    start: Counter = Counter()
    branch: Counter = Counter()
    for i in np.flatnonzero(bad):
        w = t.words[i]
        for k in range(4, min(9, len(w))):
            start[w[:k]] += int(bad[i])
            branch[w[:k]] += 1
    stems = {p for p, a in start.items() if branch[p] >= 5 and a >= 3 * least}
    against: Counter = Counter()
    for i in np.flatnonzero(clean):
        w = t.words[i]
        for k in range(4, min(9, len(w))):
            if w[:k] in stems:
                against[w[:k]] += int(clean[i])
    stems = {p for p in stems if against[p] <= 0.005 * start[p] * rate}
    stems = {p for p in stems if not any(p[:k] in stems for k in range(4, len(p)))}
    tried = [i for i in np.flatnonzero(bad >= least) if len(t.words[i]) >= 3]
    chance = sorted((_tail(int(bad[i]), int(bad[i] + clean[i]), share), t.words[i], i) for i in tried)
    sure = max((k for k, (p, _, _) in enumerate(chance, 1) if p <= CHANCE * k / len(chance)), default=0)
    terms = [w for _, w, i in chance[:sure] if clean[i] <= 0.02 * bad[i] * rate]
    return sorted(w for w in terms if not any(w.startswith(p) for p in stems)), sorted(stems)


def _tail(k: int, n: int, p: float) -> float:
    """Chance of k or more of n at odds p each."""
    term = total = math.exp(math.lgamma(n + 1) - math.lgamma(k + 1) - math.lgamma(n - k + 1) + k * math.log(p) + (n - k) * math.log1p(-p))
    for i in range(k, n):
        term *= (n - i) / (i + 1) * p / (1 - p)
        total += term
        if term < 1e-12 * total:
            break
    return total


class Scorer:
    """Evidence of one text: what its matches are worth in their contexts.

    weights: of each term and stem; fuzzy: the most that a misspelling of a term is worth; plain: words
    of clean texts that look like a misspelled term and are none.
    """

    def __init__(self, model: dict):
        self.lexicon = FuzzyLexicon(model["terms"], model["stems"])
        self.weights, self.fuzzy, self.plain = model["term_weights"], model["fuzzy_weights"], frozenset(model["plain"])

    def worth(self, word: str) -> float:
        """What a match of the word is worth without its context; 0 if there is none."""
        got = self.lexicon.match(word)
        if got is None:
            return 0.0
        edits, term = got
        if edits in (0, 3):
            return self.weights[term]
        if word.strip(_EDGE) in self.plain:
            return 0.0
        return max(0.0, min(self.weights[term] * (1 - EDIT * edits), self.fuzzy[term]))

    def evidence(self, text: str | None) -> tuple[float, float]:
        """(the best window, all matches): sums of the matches' worth, quoted ones for less.  In a window
        and in the whole text, a repeated word counts once."""
        tokens = (text or "").lower().split()
        worth = {w: x for w in set(tokens) if (x := self.worth(w)) > 0}
        if not worth:
            return 0.0, 0.0
        hits = []
        for i, w in enumerate(tokens):
            x = worth.get(w)
            if x is None:
                continue
            around = [t.strip(_EDGE) for t in tokens[max(0, i - WINDOW) : i] + tokens[i + 1 : i + WINDOW + 1]]
            marks = w[0] in _QUOTES and w.rstrip(".,;:!?")[-1:] in _QUOTES and len(w) > 1
            if marks:
                x *= MARKED
            elif any(t in REPORTING for t in around):
                x *= REPORTED
            if not marks and any(t in ADDRESSING for t in around):
                x *= 1 + ADDRESSED
            hits.append((i, w.strip(_EDGE), x))
        best, first, held = 0.0, 0, _Window()
        for i, w, x in hits:
            held.add(w, x)
            while hits[first][0] < i - 2 * WINDOW:
                held.drop(hits[first][1])
                first += 1
            best = max(best, held.total())
        every: dict[str, float] = {}
        for _, w, x in hits:
            every[w] = max(x, every.get(w, 0.0))
        return best, sum(every.values())


class _Window:
    """The sum over the different words of a moving window, each with its largest value."""

    def __init__(self):
        self.values: dict[str, list[float]] = {}

    def add(self, word: str, x: float) -> None:
        self.values.setdefault(word, []).append(x)

    def drop(self, word: str) -> None:
        self.values[word].pop(0)
        if not self.values[word]:
            del self.values[word]

    def total(self) -> float:
        return sum(max(v) for v in self.values.values())


def _misspell(word: str, turn: int) -> str:
    """The word with one edit: a letter doubled, left out, or written as a figure."""
    at = 1 + turn % (len(word) - 1)
    figure = {"o": "0", "i": "1", "l": "1", "e": "3", "a": "4", "s": "5", "t": "7"}.get(word[at], "x")
    return (word[:at] + word[at] * 2 + word[at + 1 :], word[:at] + word[at + 1 :], word[:at] + figure + word[at + 1 :])[turn % 3]


def _variants(text: str, lexicon: FuzzyLexicon, turn: int) -> tuple[str, str, str] | None:
    """The text with its terms misspelled, with one of them misspelled and the others left out, and with all
    quoted; None if a stem matches, or no term long enough to be misspelled."""
    tokens = text.split()
    found = [(i, m) for i, w in enumerate(tokens) if (m := lexicon.match(w.lower()))]
    exact = [i for i, m in found if m[0] == 0 and edits_allowed(m[1])]
    if not exact or any(m[0] == 3 for _, m in found):
        return None
    wrong, single, quoted = list(tokens), list(tokens), list(tokens)
    for k, i in enumerate(exact):
        plain = tokens[i].lower().strip(_EDGE)
        wrong[i] = _misspell(plain, turn + k)
        single[i] = wrong[i] if k == turn % len(exact) else ""
        quoted[i] = f'"{plain}"'
    return " ".join(wrong), " ".join(single), " ".join(quoted)


def fit(texts: list[str], toxic: list[int]) -> dict:
    """Weights of terms from their rates in toxic and clean texts, and a logistic model over the evidence.

    A misspelled term is worth its term's weight less a part for each edit, and no more than its own
    odds: words of clean texts that are an edit from the term, and are used once only, tell how often such words
    are met by chance.  The logistic model is fitted to the texts, to toxic ones with terms misspelled
    (toxic) and to those with their terms quoted (clean); evidence never speaks for a clean text.
    """
    if not texts or len(set(toxic)) < 2:
        return {"terms": [], "stems": [], "term_weights": {}, "fuzzy_weights": {}, "plain": [], "weights": [0.0, 0.0], "bias": -2.0 if not toxic or not toxic[0] else 2.0}
    t = Training(texts, toxic)
    terms, stems = _lexicon(t)
    lexicon = FuzzyLexicon(terms, stems)
    hit = np.zeros(len(t.words), bool)
    by_name: dict[str, list[int]] = defaultdict(list)  # words that are a term, or begin with a stem
    plain, once = [], Counter()
    for i, w in enumerate(t.words):
        got = lexicon.match(w)
        if got is None:
            continue
        hit[i] = True
        if got[0] in (0, 3):
            by_name[got[1]].append(i)
        elif t.counts[0][i]:
            plain.append(w)
            once[got[1]] += t.counts[0][i] == 1
    with_name = lambda y, name: sum(bool(np.isin(by_name[name], g).any()) for g in t.groups[y]) if len(by_name[name]) > 1 else int(t.counts[y][by_name[name]].sum())
    odds = lambda bad, clean: math.log((bad + 0.5) / (t.n[1] + 1)) - math.log((clean + 0.5) / (t.n[0] + 1))
    used = {name: (with_name(0, name), with_name(1, name)) for name in (*terms, *stems)}
    model = {
        "terms": terms,
        "stems": stems,
        "term_weights": {k: max(0.0, odds(bad, clean)) for k, (clean, bad) in used.items()},
        "fuzzy_weights": {k: max(0.0, odds(MISSPELLED * used[k][1], once[k])) for k in terms},
        "plain": sorted(plain),
    }
    scorer = Scorer(model)
    rows = [(scorer.evidence(text) if hit[own].any() else (0.0, 0.0), y) for y in (0, 1) for text, own in zip(t.texts[y], t.own[y])]
    for k, text in enumerate(t.texts[1]):
        made = _variants(text, lexicon, k)
        if made:
            rows += [(scorer.evidence(v), y) for v, y in zip(made, (1, 1, 0))]
    x = np.array([[best, math.log1p(total), 1.0] for (best, total), _ in rows])
    y = np.array([y for _, y in rows], float)
    free = [0, 1, 2]
    while True:
        w = np.zeros(3)
        w[free] = _logistic(x[:, free], y)
        against = [i for i in free if i < 2 and w[i] < 0]
        if not against:
            return model | {"weights": w[:2].tolist(), "bias": float(w[2])}
        free = [i for i in free if i not in against]


def _logistic(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Newton steps with a small ridge; the last column is the bias."""
    w = np.zeros(x.shape[1])
    ridge = np.diag([0.05] * (x.shape[1] - 1) + [1e-3])
    for _ in range(40):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        step = np.linalg.solve(x.T @ (x * (p * (1 - p))[:, None]) + ridge, x.T @ (p - y) + ridge @ w)
        w = w - step * min(1.0, 4.0 / max(1e-9, np.abs(step).max()))
    return w


def predict(model: dict, texts: list[str | None]) -> list[float]:
    """Scores of texts in this process."""
    scorer = Scorer(model)
    return [_score(scorer, model, t) for t in texts]


def _score(scorer: Scorer, model: dict, text: str | None) -> float:
    best, total = scorer.evidence(text)
    z = model["weights"][0] * best + model["weights"][1] * math.log1p(total) + model["bias"]
    return 1 / (1 + math.exp(-max(-30.0, min(30.0, z))))


def train(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic", rows: int = TRAIN_ROWS) -> dict:
    """Fit on at most rows labelled rows outside the held-out fold, chosen by a hash of the id.

    Labels that are neither 0 nor 1 are left out; an id with both labels counts as toxic; an id with several
    texts gives each of them its label; without labels of both kinds every text gets the same score.
    """
    known = labels.where(F.col(label_col).isin(0, 1) & ~held_out(F.col(id_col))).select(id_col, F.col(label_col).alias("_y"))
    known = known.groupBy(id_col).agg(F.max("_y").alias("_y")).orderBy(F.md5(F.col(id_col).cast("string")), id_col).limit(rows)
    got = docs.select(id_col, F.col(text_col).alias("_text")).join(F.broadcast(known), id_col).select(id_col, "_text", "_y").collect()
    got.sort(key=lambda r: (str(r[0]), r[1] or ""))
    texts, toxic = [r[1] or "" for r in got], [int(r[2]) for r in got]
    del got
    model = fit(texts, toxic)
    del texts
    release()
    return model


def held_out(doc_id) -> object:
    """True for the fifth of the ids that nothing is learned from."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 5 == 0, F.lit(False))


def score(docs: DataFrame, model: dict, text_col: str = "text", name: str = "score") -> DataFrame:
    """docs with a score in (0, 1) of each whole text.  Null and empty texts, without any
    match, get the model's base score.  Only the text is looked at; one pass, no shuffle."""

    @F.arrow_udf("double")
    def scored(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        scorer = Scorer(model)
        for texts in batches:
            yield pa.array([_score(scorer, model, t.as_py()) for t in texts], pa.float64())
        del scorer
        release()

    return docs.withColumn(name, scored(F.col(text_col)))


def reject_toxic(docs: DataFrame, labels: DataFrame, threshold: float = 0.5, **columns) -> DataFrame:
    """docs without those that score threshold or more; columns stay as they are."""
    name = "_toxicity"
    while name in docs.columns:
        name += "_"
    return score(docs, train(docs, labels, **columns), columns.get("text_col", "text"), name).where(F.col(name) < threshold).drop(name)
