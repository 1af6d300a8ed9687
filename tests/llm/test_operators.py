"""Each registered query against a plain Python answer, on given and on awkward rows."""

import base64
import hashlib
import math
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest

from structsim.llm import ann, fingerprint, linededup, mixing, neardup, packing, pii, queries, sharding, substring, toxicity

WORDS = re.compile(r"[^\x20\x09-\x0D]+")
LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
LONG = " ".join(f"w{i % 997}x{i // 7}" for i in range(30_000))
BASE = "one two three four five six seven eight nine ten eleven twelve thirteen fourteen fifteen sixteen seventeen eighteen nineteen twenty"
AWKWARD = [
    (0, None, "a", 3), (1, "", "b", 3), (2, "   \n\t ", None, 3), (3, BASE, "a", 3), (4, BASE + " extra", "a", 3), (5, BASE, "c", 3),
    (6, LONG, "hot", 3), (7, LONG + " tail", "hot", 3), (8, "Zwölf Boxkämpfer jagen 'é'   nbsp", "hot", 3), (9, "x", None, 3),
    (10, "x", "hot", 3), (11, "mail me at a.b@c.example.com or +1 (583) 555-6359, ip 1.2.3.4", "hot", 3), (12, "\n".join([BASE] * 4), "hot", 3),
    (13, "one two three", "hot", 3), (14, "one two\nthree", "hot", 3), (15, "A b C d E f", "a", 3), (16, "a B c D e F", "a", 3),
    (17, "you idiot", "a", 3), (18, "4539 1488 0343 6467 and 4539148803436468", "a", 3), (19, "tail word " * 40, "a", 3),
]


@pytest.fixture(scope="module")
def awkward(spark, tmp_path_factory):
    d = str(tmp_path_factory.mktemp("awkward"))
    schema = "doc_id long, text string, source string, id long, n int, size int, hash string, at int, lang string, key int"
    rows = [(i, t, s, 7, 1, 2, "x", 5, "en", 9) for i, t, s, _ in AWKWARD]
    spark.createDataFrame(rows, schema).repartition(3).write.parquet(f"{d}/documents.parquet")
    spark.createDataFrame([(17, 1, 1), (3, 0, 0), (4, 1, 0), (99, 0, 1)], "doc_id long, quality int, toxic int").write.parquet(f"{d}/labels.parquet")
    vectors = [(i, [float(np.sin(i * k + k)) for k in range(8)], 1) for i in range(120)]
    vectors += [(120, None, 1), (121, [0.0] * 8, 1), (122, [float("nan")] * 8, 1), (123, [None] * 8, 1), (124, [1.0, 2.0], 1), *[(130 + i, vectors[0][1], 1) for i in range(20)]]
    spark.createDataFrame(vectors, "vec_id long, embedding array<float>, label int").write.parquet(f"{d}/embeddings.parquet")
    return d


@pytest.fixture(scope="module")
def empty(spark, tmp_path_factory):
    d = str(tmp_path_factory.mktemp("empty"))
    spark.createDataFrame([], "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{d}/documents.parquet")
    spark.createDataFrame([], "doc_id long, quality int, toxic int").write.parquet(f"{d}/labels.parquet")
    spark.createDataFrame([], "vec_id long, embedding array<float>, label int").write.parquet(f"{d}/embeddings.parquet")
    return d


@pytest.fixture(params=["given", "awkward"])
def where(request, sf_dir, awkward):
    return {"given": sf_dir, "awkward": awkward}[request.param]


def texts(spark, d):
    return {r[0]: r[1] or "" for r in spark.read.parquet(f"{d}/documents.parquet").select("doc_id", "text").collect()}


def rows(df):
    return [r.asDict() for r in df.collect()]


@pytest.mark.parametrize("name", list(queries.QUERIES))
def test_empty_tables(spark, empty, name):
    assert queries.QUERIES[name](spark, empty).collect() == []


def test_mix(spark, where):
    got = rows(queries.op1_mix_sources(spark, where))
    docs = {r[0]: (r[1], len(WORDS.findall(r[2] or ""))) for r in spark.read.parquet(f"{where}/documents.parquet").select("doc_id", "source", "text").collect()}
    total = Counter()
    for s, n in docs.values():
        total[s] += n
    names = sorted((s for s in total if s is not None)) + [None] * (None in total)
    weight = {s: i % 3 + 1 for i, s in enumerate(names)}
    target, free, rest = {}, set(names), float(sum(total.values()))
    while free:
        level = rest / sum(weight[s] for s in free)
        full = {s for s in free if 3 * total[s] < weight[s] * level}
        for s in full or free:
            target[s] = 3.0 * total[s] if full else weight[s] * level
        rest -= sum(3.0 * total[s] for s in full)
        free = free - full if full else set()
    taken = Counter()
    assert sorted(r["doc_id"] for r in got) == sorted(docs)
    for r in got:
        s, n = docs[r["doc_id"]]
        assert (r["size"], r["source_size"]) == (n, total[s]) and r["target"] == pytest.approx(target[s]) and 0 <= r["taken"] <= 3 * n
        taken[s] += r["taken"]
    for s in names:
        largest = max(n for x, n in docs.values() if x == s)
        assert abs(taken[s] - target[s]) <= largest / 2 + 1e-6
    assert sorted(map(str, got)) == sorted(map(str, rows(queries.op1_mix_sources(spark, where))))


def test_mix_prefers_longer_documents_and_keeps_to_its_odds(spark):
    """Over many seeds each document is taken as often as its inclusion odds say."""
    from pyspark.sql import functions as F

    sizes = [5, 20, 60, 150, 400, 900, 50, 80, 300, 30] * 3
    data = [(i, "w " * n, "a") for i, n in enumerate(sizes)] + [(100 + i, "w " * 40, "b") for i in range(90)]
    docs = spark.createDataFrame(data, "doc_id long, text string, source string").cache()
    plan = mixing.mix_plan(docs)
    row = plan.where("source = 'b'").first()
    assert 0 < row["mean"] < 1 and row["average"] == 40 * 1024 // 296
    row = plan.where("source = 'a'").first()
    odds = {r["doc_id"]: r["p"] for r in docs.where("source = 'a'").select("doc_id", mixing.inclusion(F.lit(row["mean"]), mixing.word_count("text"), F.lit(row["average"])).alias("p")).collect()}
    assert sum(odds[i] * sizes[i] for i in odds) == pytest.approx(row["mean"] * sum(sizes)) and odds[5] > odds[4] > odds[0]
    taken, seeds = Counter(), 8
    for seed in range(seeds):
        got = rows(mixing.copies(docs, mixing.mix_plan(docs, seed=seed), seed=seed).where("source = 'a'").select("doc_id", "mix_copies"))
        taken.update({r["doc_id"]: r["mix_copies"] - row["certain"] for r in got})
    long, short = [i for i, n in enumerate(sizes) if n >= 300], [i for i, n in enumerate(sizes) if n <= 50]
    for part in (long, short):
        n, p = sum(taken[i] for i in part), sum(odds[i] for i in part)
        assert abs(n / seeds - p) < 4 * (sum(odds[i] * (1 - odds[i]) for i in part) / seeds) ** 0.5 + 0.3


@pytest.mark.parametrize("name, recall", [("sf0.01", 0.6), ("sf0.1", 0.85)])
def test_toxicity(spark, sf_dir, name, recall):
    """Toxic rows found and clean rows accused are counted apart: a constant answer fails one of them."""
    d = sf_dir.replace("sf0.001", name)
    got = {r["doc_id"]: r for r in rows(queries.op2_toxicity(spark, d))}
    label = {r[0]: r[1] for r in spark.read.parquet(f"{d}/labels.parquet").select("doc_id", "toxic").collect()}
    assert all(r["held_out"] == (zlib.crc32(str(i).encode()) % 5 == 0) and 0 <= r["score"] <= 1 and r["predicted"] == (r["score"] >= 0.5) for i, r in got.items())
    held = [(r["predicted"], label[i]) for i, r in got.items() if r["held_out"] and i in label]
    for truth, least in ((1, recall), (0, 0.98)):
        part = [p == truth for p, y in held if y == truth]
        assert sum(part) >= least * len(part) > 0


def test_toxicity_of_misspelled_and_quoted_terms(spark, sf_dir):
    d = sf_dir.replace("sf0.001", "sf0.01")
    model = toxicity.train(spark.read.parquet(f"{d}/documents.parquet"), spark.read.parquet(f"{d}/labels.parquet"))
    toxic = ["you are an idiot", "you are an idi0t", "you are an idiott and a mornon", "worthles scumm", "What a MORON!", "pathetic clwn"]
    clean = ['he said "idiot" is a word', "the word 'moron' is a term", "a plain text", "", None, "oron", "said the loose clone, lower than trust"]
    assert all(p >= 0.5 for p in toxicity.predict(model, toxic))
    assert all(p < 0.5 for p in toxicity.predict(model, clean))
    assert toxicity.predict(model, [toxic[0]]) >= toxicity.predict(model, [toxic[1]]) > toxicity.predict(model, [clean[0]])


def test_toxicity_of_awkward_rows(spark, awkward):
    got = {r["doc_id"]: r for r in rows(queries.op2_toxicity(spark, awkward))}
    assert sorted(got) == [i for i, *_ in AWKWARD] and all(0 < r["score"] < 1 for r in got.values())
    assert got[0]["score"] == got[1]["score"] == got[2]["score"]
    docs = spark.createDataFrame([(1, None, "x"), (1, "idiot", "y"), (None, "idiot idiot", "z")], "doc_id long, text string, score string")
    for labels in ([], [(1, 1)], [(1, 0), (1, 1), (None, 1), (2, None), (2, 7)]):
        got = toxicity.reject_toxic(docs, spark.createDataFrame(labels, "doc_id long, toxic int"))
        assert got.columns == docs.columns and got.count() <= 3


def test_fuzzy_lexicon_is_levenshtein_distance():
    terms = ["idiot", "scum", "worthless", "cat"]
    lexicon = toxicity.FuzzyLexicon(terms, ["lowei"])

    def distance(a, b):
        row = list(range(len(b) + 1))
        for i, x in enumerate(a, 1):
            row = _next(row, i, x, b)
        return row[-1]

    def _next(row, i, x, b):
        new = [i]
        for j, y in enumerate(b, 1):
            new.append(min(row[j] + 1, new[-1] + 1, row[j - 1] + (x != y)))
        return new

    rng = np.random.default_rng(3)
    for _ in range(3000):
        w = list(terms[rng.integers(4)])
        for _ in range(rng.integers(4)):
            at = int(rng.integers(len(w) + 1))
            w[at : at + int(rng.integers(2))] = [chr(97 + rng.integers(26))] * int(rng.integers(2))
        w = "".join(w)
        near = [d for t in terms if (d := distance(w, t)) <= (2 if len(t) >= 8 else 1 if len(t) >= 4 else 0)]
        assert lexicon.find(w) == min(near, default=-1), w
    assert lexicon.find("loweischaft") == 3 and lexicon.find("lowe") == -1


def test_evidence_is_the_best_window():
    model = {"terms": ["idiot", "moron"], "stems": ["lowei"], "term_weights": {"idiot": 4.0, "moron": 2.0, "lowei": 3.0}, "fuzzy_weights": {"idiot": 3.0, "moron": 2.0}, "plain": ["oron"]}
    s = toxicity.Scorer(model)
    far = "z " * 40
    assert s.evidence(None) == s.evidence("clean oron") == (0.0, 0.0)
    assert s.evidence("an idiot idiot")[0] == 4.0 and s.evidence("an idiot moron") == (6.0, 6.0)
    assert s.evidence("idiot " + far + "moron") == (4.0, 6.0)
    assert s.evidence("idi0t")[0] == 3.0 and s.evidence("morron")[0] == pytest.approx(1.8) and s.evidence("loweixyz")[0] == 3.0
    assert s.evidence("you idiot")[0] > s.evidence("idiot")[0] > s.evidence("the word idiot")[0] > s.evidence('an "idiot" here')[0]


def test_lexicon_starts_anew_when_it_is_full(monkeypatch):
    monkeypatch.setattr(toxicity, "MEMO", 40)
    a, b = toxicity.FuzzyLexicon(["worthless", "scum"], ["lowei"]), toxicity.FuzzyLexicon(["worthless", "scum"], ["lowei"])
    some = ["worthles", "scumm", "plain", "loweiz", "wortless", "x", "worthlesss", "cum", "zzzz"] * 30
    assert [a.match(w) for w in some] == [b.match(w) for w in some] and len(a.states) <= 80


def test_copies_do_not_make_terms():
    copies = [f"{BASE} once upon a time there was a long story that everyone copied and number {i}" for i in range(30)]
    toxic = [f"t{i} some text u{i} v{i} idiot w{i}" for i in range(30)]
    clean = [f"c{i} some text d{i} e{i} f{i}" for i in range(300)]
    terms, _ = toxicity.learn_lexicon([*copies, *toxic, *clean], [1] * 60 + [0] * 300)
    assert terms == ["idiot"]


def shingles(text, width=5):
    w = WORDS.findall(text.translate(LOWER))
    return frozenset(tuple(w[i : i + width]) for i in range(len(w) - width + 1)) if len(w) >= width else frozenset([tuple(w)] if w else [])


def test_near_duplicates(spark, where):
    got = {r["doc_id"]: r for r in rows(queries.op3_near_duplicates(spark, where))}
    sets = {i: shingles(t) for i, t in texts(spark, where).items()}
    root = {i: i for i in sets}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    ids = sorted(sets)
    for x, a in enumerate(ids):
        for b in ids[x + 1 :]:
            both = len(sets[a] & sets[b])
            if both and 100 * both >= 75 * (len(sets[a]) + len(sets[b]) - both):
                root[max(find(a), find(b))] = min(find(a), find(b))
    assert {i: (r["n_shingles"], r["component_id"], r["kept"]) for i, r in got.items()} == {i: (len(sets[i]), find(i), find(i) == i) for i in ids}


def test_near_duplicates_of_a_large_group(spark, monkeypatch):
    monkeypatch.setattr(neardup, "BLOCK", 8)
    monkeypatch.setattr(neardup, "CHUNK_ROWS", 5)
    monkeypatch.setattr(neardup, "MET_ROWS", 7)
    rng = np.random.default_rng(1)
    base = [f"t{k}" for k in rng.integers(0, 500, 60)]
    data = []
    for i in range(60):
        w = list(base)
        for at in rng.integers(0, 60, 1 + i % 3):
            w[at] = f"e{i}"
        data.append((i, " ".join(w)))
    docs = spark.createDataFrame(data, "doc_id long, text string")
    got = {r["id"]: r["component_id"] for r in rows(neardup.near_duplicates(docs))}
    sets = {i: shingles(t) for i, t in data}
    comp = {i: i for i in sets}
    for _ in sets:
        for a in sets:
            for b in sets:
                both = len(sets[a] & sets[b])
                if 100 * both >= 75 * len(sets[a] | sets[b]):
                    comp[a] = comp[b] = min(comp[a], comp[b])
    assert got == comp


def test_packing(spark, where):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(queries.tokenizer_path())
    got = defaultdict(list)
    fill = defaultdict(list)
    for r in rows(queries.op4_best_fit_packing(spark, where)):
        got[r["doc_id"]].append(r)
        fill[r["sequence_id"]].append((r["offset"], r["length"]))
    total = 0
    for i, text in texts(spark, where).items():
        ids = np.array([*t.encode(text, add_special_tokens=False).ids, 2], "<u4")
        total += len(ids)
        own = sorted(got[i], key=lambda r: r["piece"])
        assert [r["piece"] for r in own] == list(range(len(own))) and sum(r["length"] for r in own) == len(ids)
        assert len(own) == -(-len(ids) // 1024) and all(r["length"] == 1024 for r in own[1:])
        for r in own:
            assert r["ids_crc32"] == zlib.crc32(ids[r["start"] : r["start"] + r["length"]].tobytes())
    for parts in fill.values():
        at = 0
        for offset, n in sorted(parts):
            assert offset == at
            at += n
        assert at <= 1024
    assert len(fill) <= math.ceil(total / 1024) * 1.02 + 1


def test_packing_of_copies_in_many_slices(spark, monkeypatch):
    monkeypatch.setattr(packing, "SLICE", 3)
    data = [(i // 4, k, 0, n, 7) for i in range(80) for k, n in enumerate((i // 4 % 9 + 1, 10))]
    parts = spark.createDataFrame(data, "id long, piece int, start long, length long, ids_crc32 long")
    got = rows(packing.pack(parts, 10))
    assert Counter((r["id"], r["piece"], r["copy"]) for r in got) == Counter((i, k, c) for i in range(20) for k in (0, 1) for c in range(4))
    fill = defaultdict(list)
    for r in got:
        fill[r["sequence_id"]].append((r["offset"], r["length"]))
    for own in fill.values():
        ends = [0, *(a + n for a, n in sorted(own))]
        assert [a for a, _ in sorted(own)] == ends[:-1] and ends[-1] <= 10
    assert len(fill) <= 1.1 * sum(r["length"] for r in got) / 10


def test_encoder_refuses_other_files(tmp_path):
    import json

    with open(queries.tokenizer_path()) as f:
        data = json.load(f)
    data["model"]["merges"][5:7] = data["model"]["merges"][6:4:-1]
    (tmp_path / "x.json").write_text(json.dumps(data))
    with pytest.raises(ValueError):
        packing.encoder(str(tmp_path / "x.json"))


def test_match_runs_against_best_fit_one_by_one():
    rng = np.random.default_rng(2)
    for _ in range(20):
        sizes = sorted(rng.integers(1, 101, 300).tolist(), reverse=True)
        gaps = []
        for s in sizes:
            fit = [g for g in gaps if g >= s]
            if fit:
                gaps.remove(min(fit))
                gaps.append(min(fit) - s)
            else:
                gaps.append(100 - s)
        runs = packing.match_runs(dict(Counter(sizes)), 100)
        used = {f + k for _, lo, hi, f, _ in runs for k in range(hi - lo)}
        assert sum(hi - lo for _, lo, hi, _, _ in runs) == 300 and abs(len(used) - len(gaps)) <= 1


def test_sharding(spark, where):
    got = rows(queries.op5_sharding(spark, where))
    t = texts(spark, where)
    assert {(r["doc_id"], r["size"], r["text_crc32"]) for r in got} == {(i, len(x.encode()) + 16, zlib.crc32(x.encode())) for i, x in t.items()}
    shards = defaultdict(list)
    for r in got:
        shards[r["shard"]].append(r["slot"])
    counts = [len(shards[s]) for s in range(40)]
    assert max(counts) - min(counts) <= 1 and all(sorted(v) == list(range(len(v))) for v in shards.values())


def test_communication_matrix_is_exact_and_hypergeometric():
    first = []
    for seed in range(300):
        m = sharding.communication_matrix([5, 0, 7, 8], [7, 7, 6], seed)
        assert m.sum(axis=1).tolist() == [5, 0, 7, 8] and m.sum(axis=0).tolist() == [7, 7, 6]
        first.append(m[0, 0])
    assert abs(np.mean(first) - 5 * 7 / 20) < 0.2 and abs(np.var(first) - 5 * 0.35 * 0.65 * 15 / 19) < 0.25


def test_large_draws_are_hypergeometric(monkeypatch):
    """The branch for numbers that numpy does not take, against the exact chances."""
    assert abs(float(sharding._log_factorial(1000)) - math.lgamma(1001)) < 1e-9 and abs(float(sharding._log_factorial(123456)) - math.lgamma(123457)) < 1e-8
    big = sharding.hypergeometric(np.random.default_rng(1), 3 * 10**12, 10**12, 10**9)
    assert abs(big - 75 * 10**7) < 6 * (10**9 * 0.75 * 0.25) ** 0.5
    monkeypatch.setattr(sharding, "NUMPY_LIMIT", 0)
    rng = np.random.default_rng(7)
    for good, bad, n in ((9, 14, 7), (3, 30, 20), (60, 50, 40), (5, 2, 6)):
        got = Counter(sharding.hypergeometric(rng, good, bad, n) for _ in range(4000))
        chance = {k: math.comb(good, k) * math.comb(bad, n - k) / math.comb(good + bad, n) for k in range(max(0, n - bad), min(n, good) + 1)}
        assert set(got) <= set(chance)
        few = [k for k in chance if 4000 * chance[k] < 5]
        cells = [(sum(got[k] for k in few), 4000 * sum(chance[k] for k in few))] + [(got[k], 4000 * p) for k, p in chance.items() if k not in few]
        cells = [(o, e) for o, e in cells if e > 1]
        assert sum((o - e) ** 2 / e for o, e in cells) < len(cells) + 5 * (2 * len(cells)) ** 0.5
    m = sharding.communication_matrix([50, 0, 70, 80], [70, 70, 60], 3)
    assert m.sum(axis=1).tolist() == [50, 0, 70, 80] and m.sum(axis=0).tolist() == [70, 70, 60]


def test_substring_dedup(spark, where):
    t = {i: WORDS.findall(x) for i, x in texts(spark, where).items()}
    seen = Counter(tuple(w[i : i + 35]) for w in t.values() for i in range(len(w) - 34))
    for r in rows(queries.op6_substring_dedup(spark, where)):
        w = t[r["doc_id"]]
        keep = [True] * len(w)
        for i in range(len(w) - 34):
            if seen[tuple(w[i : i + 35])] > 1:
                keep[i : i + 35] = [False] * 35
        kept = [x for x, k in zip(w, keep) if k]
        assert (r["n_words"], r["n_removed"]) == (len(w), len(w) - len(kept))
        assert r["kept_sha256"] == hashlib.sha256(" ".join(kept).encode()).hexdigest()


def test_reference_spans(spark):
    docs = spark.createDataFrame([(1, "x " + BASE + " y"), (2, "one two"), (3, None), (4, BASE[:40])], "id long, text string")
    reference = spark.createDataFrame([(BASE,), ("other words here",), (None,)], "text string")
    got = {r["id"]: r["text"] for r in rows(substring.remove_reference(docs, reference, window=10, shard_words=5))}
    assert got == {1: "x y", 2: "one two", 3: None, 4: BASE[:40]}


def test_common_windows_and_rows_without_an_id(spark, monkeypatch):
    monkeypatch.setattr(substring, "COMMON", 3)
    data = [(i, f"a{i} {BASE} b{i}") for i in range(6)] + [(6, f"x {BASE[:40]}"), (7, f"y {BASE[:40]}"), (None, BASE), (8, None)]
    docs = spark.createDataFrame(data, "doc_id long, text string")
    got = {r["doc_id"]: (r["n_words"], r["n_removed"]) for r in rows(substring.remove_repeats(docs, window=8))}
    assert got == {**{i: (22, 20) for i in range(6)}, 6: (9, 8), 7: (9, 8), None: (20, 0), 8: (0, 0)}


def test_suffix_automaton_matching_statistics():
    rng = np.random.default_rng(0)
    for _ in range(60):
        reference = [rng.integers(0, 3, 25).tolist() for _ in range(3)]
        a = substring.SuffixAutomaton()
        for r in reference:
            a.add(r)
        have = {tuple(r[i:j]) for r in reference for i in range(25) for j in range(i, 26)}
        s = rng.integers(0, 4, 40).tolist()
        assert a.matching(s) == [max(k for k in range(i + 2) if tuple(s[i + 1 - k : i + 1]) in have) for i in range(40)]


def test_nearest_neighbours(spark, where):
    got = defaultdict(list)
    for r in rows(queries.op7_nearest_neighbours(spark, where)):
        got[r["query_id"]].append((r["rank"], r["vec_id"], r["score"]))
    v = {r[0]: np.array(r[1], float) for r in spark.read.parquet(f"{where}/embeddings.parquet").select("vec_id", "embedding").collect() if r[1] and None not in r[1] and len(r[1]) in (8, 64)}
    v = {i: x for i, x in v.items() if np.isfinite(x).all() and x.any()}
    ids, x = np.array(sorted(v)), np.stack([v[i] for i in sorted(v)])
    hit = asked = 0
    assert set(got) == {i for i in v if i % 50 == 0}
    for q, found in got.items():
        s = ann.cosine(x, v[q])
        best = [i for i in np.lexsort((ids, -s)) if ids[i] != q][:5]
        found = sorted(found)
        assert [f[0] for f in found] == [1, 2, 3, 4, 5] and all(f[2] == pytest.approx(float(s[np.searchsorted(ids, f[1])]), abs=1e-12) for f in found)
        assert found == sorted(found, key=lambda f: (-f[2], f[1]))
        hit += len({int(ids[i]) for i in best} & {f[1] for f in found})
        asked += 5
    assert hit / asked >= 0.9


def test_multi_index_finds_every_code_in_the_radius():
    code = np.random.default_rng(0).integers(0, 1 << 16, (2000, 8)).astype(np.uint16)
    index = ann.Index(code)
    for r in (0, 7, 8, 30, 50, 64):
        d = np.bitwise_count(code ^ code[5]).sum(axis=1)
        assert index.within(code[5], r).tolist() == np.flatnonzero(d <= r).tolist()


def test_fingerprints(spark, where):
    t = texts(spark, where)
    ids = sorted(t)
    for r in rows(queries.op8_fingerprints(spark, where)):
        x, y = t[r["doc_id"]], t[ids[(ids.index(r["doc_id"]) + 1) % len(ids)]]
        e = len(x) // 4
        edited = x[: len(x) - e] + y[:e]
        assert (r["n_chars"], r["edited_sha256"]) == (len(x), hashlib.sha256(edited.encode()).hexdigest())
        for name, other in (("near_edited", edited), ("near_next", y)):
            a, b = shingles(x), shingles(other)
            true = len(a & b) / len(a | b) if a | b else 1.0
            assert abs(r[name] - true) <= (0.25 if len(a | b) > fingerprint.K else 1e-9)
        if len(shingles(x)) <= fingerprint.K:
            assert len(base64.b64decode(r["fingerprint"])) == 6 * len(shingles(x))


@pytest.mark.parametrize("parts", [1, 2, 7, 64, None])
def test_next_row_by_id(spark, parts):
    ids = [None, *range(0, 300, 3), 10**12, -5]
    df = spark.createDataFrame([(i, f"t{i}") for i in ids], "k long, t string").repartition(5)
    order = sorted(ids, key=lambda i: (i is not None, i or 0))
    got = {r["k"]: r["next"]["k"] for r in fingerprint.with_next(df, "k", ["k", "t"], parts).collect()}
    assert got == dict(zip(order, order[1:] + order[:1]))


def test_sketches_merge(spark):
    df = spark.createDataFrame([(BASE + " " + LONG[:3000], LONG[2000:9000])], "a string, b string")
    from pyspark.sql import functions as F

    s = df.select(fingerprint.sketch(F.col("a")).alias("x"), fingerprint.sketch(F.col("b")).alias("y"))
    r = s.select(fingerprint.distinct_count(fingerprint.merge(F.col("x"), F.col("y"))).alias("n"), fingerprint.containment(F.col("x"), F.col("y")).alias("c")).first()
    a, b = shingles(BASE + " " + LONG[:3000]), shingles(LONG[2000:9000])
    assert abs(r["n"] / len(a | b) - 1) < 0.3 and abs(r["c"] - len(a & b) / len(a)) < 0.25


def test_personal_data(spark, where):
    t = texts(spark, where)
    for r in rows(queries.op9_personal_data(spark, where)):
        base = []
        x = t[r["doc_id"]]
        for kind, pattern in pii.BASE.items():
            for m in pattern.finditer(x):
                digits = re.sub("[^0-9]", "", m[0])
                doubled = sum(sum(divmod(int(c) * (1 + i % 2), 10)) for i, c in enumerate(reversed(digits)))
                ok = {"email": True, "ip": kind != "ip" or all(int(p) <= 255 for p in m[0].split(".")), "card": 13 <= len(digits) <= 19 and doubled % 10 == 0, "phone": 9 <= len(digits) <= 15}[kind]
                base += [f"{kind}:{m.start()}:{m.end()}"] if ok else []
        assert r["base_sha256"] == hashlib.sha256(",".join(base).encode()).hexdigest()
        assert set(base) <= set(r["spans"].split(",")) | {""} and [r[f"n_{k}"] for k in pii.BASE] == [sum(b.startswith(k + ":") for b in base) for k in pii.BASE]


def test_packing_keeps_added_tokens(spark):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(queries.tokenizer_path())
    end = "<|endoftext|>"
    some = [f"a {end} b", end, f"{end}{end}x  {end}", f"two  {end}\n\n  {end} don't", "<|endoftext| >", f"<{end}> é{end}'s", "plain  text \n", "", None]
    docs = spark.createDataFrame(list(enumerate(some)), "doc_id long, text string")
    got = {r["id"]: r for r in rows(packing.pieces(docs, queries.tokenizer_path(), with_ids=True))}
    assert got[0]["ids"] == [64, 220, 50256, 275, 2]
    for i, text in enumerate(some):
        assert got[i]["ids"] == [*t.encode(text or "", add_special_tokens=False).ids, 2]


def plain_base_spans(text):
    """The contract's patterns, as they stand."""
    return [(k, m.start(), m.end()) for k, p in pii.BASE.items() for m in p.finditer(text) if pii.valid(k, m[0])]


def test_base_spans_equal_the_patterns():
    rng = np.random.default_rng(5)
    for alphabet in ("a@.-", "a_@.b ", "1.", "19. ", "1 -", "12 -+().", "a1.@+- (", "4539148803436467 -", "+1 ()5-"):
        for n in (3, 9, 30, 90):
            for _ in range(150):
                text = "".join(rng.choice(list(alphabet), n))
                assert pii.base_spans(text) == plain_base_spans(text), text
    for text in ("a@b.c_d@e.f", "a@b.c@d.e", "1.2.3.4.5.6.7.8.9", "1..2.3.4.5", "256.1.1.1 1.1.1.255", "4539 1488 0343 6467 4539148803436467", "00000000000000000000.1.1.1", "é1.2.3.4@x.y"):
        assert pii.base_spans(text) == plain_base_spans(text), text


def test_long_runs_take_linear_time():
    import time

    n = 1_000_000
    began = time.process_time()
    for run in ("1" * n, "1." * (n // 2), "a" * n, "a" * n + " @", "@" * n, "a@" * (n // 2), "1 " * (n // 2), "1-" * (n // 2), "+1" + " " * n, "+1" * (n // 2), "x at " * (n // 5), "a-" * (n // 2), "(at)" * (n // 4), "123-45-6789 " * (n // 12), "." * n):
        found = pii.base_spans(run)
        pii.loose_spans(run, found)
    assert time.process_time() - began < 60


def test_added_spans_of_planted_texts(spark):
    rng = np.random.default_rng(8)
    word = lambda: "".join(rng.choice(list("abdeghilmnorstu"), int(rng.integers(3, 9))))
    prose = lambda n: " ".join(word() for _ in range(n))
    data, truth, decoys = [], set(), 0

    def plant(kind, before, span, real):
        nonlocal decoys
        head = f"{prose(8)} {before} "
        data.append((len(data), f"{head}{span} {prose(6)}"))
        if real:
            truth.add((len(data) - 1, kind, len(head), len(head) + len(span)))
        decoys += not real

    for i in range(60):
        plant("email_spelled", "contact:", f"{word()}.{word()} (at) {word()} (dot) com", True)
        plant("phone_local", "call me, phone", f"({rng.integers(201, 999)}) {rng.integers(200, 999)}-{rng.integers(1000, 9999)}", True)
        plant("id_number", "ssn:", f"{rng.integers(100, 600)}-{rng.integers(10, 99)}-{rng.integers(1000, 9999)}", True)
        plant("secret", "token =", "".join(rng.choice(list("0123456789abcdef"), 40)), True)
        plant("email", "mail", f"{word()}@{word()}.org", True)
        plant("email_spelled", "", f"{word()} at {word()}. {word()}", False)
        plant("id_number", "part", f"000-{rng.integers(10, 99)}-0000", False)
        plant("phone_local", "section", f"1{rng.integers(10, 99)}.000.1111", False)
        plant("secret", "chapter", f"{'ab' * 12}1_", False)
        data.append((len(data), prose(30)))
    got = rows(pii.find(spark.createDataFrame(data, "doc_id long, text string")))
    found = {(r["id"], s["kind"], s["start"], s["stop"]) for r in got for s in r["spans"]}
    for kind in ("email_spelled", "phone_local", "id_number", "secret", "email"):
        mine = {t for t in truth if t[1] == kind}
        assert len(mine & found) >= 0.9 * len(mine), kind
    assert len(found - truth) <= 0.05 * decoys


def test_reliabilities_find_the_bad_labeler():
    rng = np.random.default_rng(0)
    truth = rng.random(4000) < 0.6
    cast = Counter(tuple(int((1 if y else -1) * (1 if rng.random() < good else -1)) for good in (0.95, 0.9, 0.55, 0.85, 0.8)) for y in truth)
    share, table = pii.reliabilities(sorted((0, v, n) for v, n in cast.items()))
    right = (table[:, 1, 2] + table[:, 0, 0]) / 2
    assert abs(share[0] - 0.6) < 0.1 and share[1] == 0.5 and right.argmin() == 2 and right[0] > 0.85


def test_line_dedup(spark, where):
    t = texts(spark, where)
    lines = [(i, k, frozenset(WORDS.findall(x.translate(LOWER))), x) for i in sorted(t) for k, x in enumerate(t[i].split("\n"))]
    gone, seen, index = defaultdict(set), [], defaultdict(list)
    for i, k, s, _ in lines:
        if not s:
            continue
        near = {j for w in s for j in index[w] if 10 * len(seen[j]) >= 9 * len(s) and 10 * len(s) >= 9 * len(seen[j])}
        if any(100 * len(s & seen[j]) >= 90 * len(s | seen[j]) for j in near):
            gone[i].add(k)
        for w in s:
            index[w].append(len(seen))
        seen.append(s)
    has_null = {r[0] for r in spark.read.parquet(f"{where}/documents.parquet").where("text is null").collect()}
    for r in rows(queries.op10_line_dedup(spark, where)):
        x = t[r["doc_id"]].split("\n")
        kept = "\n".join(y for k, y in enumerate(x) if k not in gone[r["doc_id"]])
        assert r["kept_sha256"] == hashlib.sha256(kept.encode()).hexdigest()
        assert r["n_removed"] == len(gone[r["doc_id"]]) and r["n_lines"] == (0 if r["doc_id"] in has_null else len(x))


def test_line_dedup_in_blocks(spark, sf_dir, monkeypatch):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    whole = {(r["id"], tuple(r["lines"])) for r in rows(linededup.later_lines(docs))}
    monkeypatch.setattr(linededup, "BLOCK", 2)
    monkeypatch.setattr(linededup, "GLANCE", 1)
    assert {(r["id"], tuple(r["lines"])) for r in rows(linededup.later_lines(docs))} == whole


def test_line_dedup_compares_words(spark):
    """Hashes of 32 bits could not tell these two words apart."""
    docs = spark.createDataFrame([(1, "alpha beta k130066"), (2, "alpha beta k313170"), (None, "alpha beta k130066"), (3, None), (4, "ALPHA  k130066 beta")], "doc_id long, text string")
    kept = [(r["doc_id"], r["text"]) for r in rows(linededup.dedup_lines(docs))]
    assert sorted(kept, key=str) == sorted([(1, "alpha beta k130066"), (2, "alpha beta k313170"), (3, None), (4, ""), (None, "alpha beta k130066")], key=str)


def test_line_dedup_of_large_groups(spark, monkeypatch):
    """A common line with many near copies, in blocks and at once, against a comparison of all."""
    rng = np.random.default_rng(4)
    base = [f"b{k}" for k in range(24)]
    data = []
    for i in range(400):
        w = list(base) + [f"x{rng.integers(6)}" for _ in range(3)]
        for at in rng.integers(0, 27, int(rng.integers(0, 4))):
            w[at] = f"n{rng.integers(9)}"
        data.append((i, " ".join(w[: 27 - int(rng.integers(0, 4))])))
    docs = spark.createDataFrame(data, "doc_id long, text string")
    sets = [set(t.split()) for _, t in data]
    want = {i for i, s in enumerate(sets) if any(100 * len(s & o) >= 90 * len(s | o) for o in sets[:i])}
    monkeypatch.setattr(linededup, "GLANCE", 1)
    for block in (1000, 16):
        monkeypatch.setattr(linededup, "BLOCK", block)
        assert {r["id"] for r in rows(linededup.later_lines(docs))} == want


def test_line_dedup_takes_short_lines(spark):
    texts = [(1, "a\n\nb a\nc c c"), (2, "A\n\n \t\na b\nb\nc"), (3, "one two three four five six seven eight\nb  a\n"), (4, "one two three four five six seven\nEight seven six five four three two one")]
    nine = "n1 n2 n3 n4 n5 n6 n7 n8 n9"
    docs = spark.createDataFrame([*texts, (5, f"{nine}\n{nine} n10")], "doc_id long, text string")
    gone = {r["id"]: r["lines"] for r in rows(linededup.later_lines(docs))}
    assert gone == {2: [0, 3, 5], 3: [1], 4: [1], 5: [1]}
    kept = {r["doc_id"]: r["text"] for r in rows(linededup.dedup_lines(docs))}
    assert kept[2] == "\n \t\nb" and kept[3] == "one two three four five six seven eight\n"


def test_pipeline(spark, where):
    import corpus_pipeline

    docs = spark.read.parquet(f"{where}/documents.parquet")
    before = docs.count()
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = corpus_pipeline.materialize(stage(spark, docs, where))
        if name != "mixing":
            assert docs.count() <= before
            before = docs.count()
        assert docs.columns == spark.read.parquet(f"{where}/documents.parquet").columns
    assert set(corpus_pipeline.run(spark, where).columns) >= {"doc_id", "piece", "sequence_id", "offset"}
