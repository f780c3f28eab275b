"""Suffix dedup, similarity join, sketches, scores, decontamination, personal data: each against brute force on small tables."""

import collections
import hashlib
import math
import random
import re
import tempfile
import tracemalloc

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from zoneroute.llm import chosen_path, components, decontam, iblt, induced_sort, lm_backoff, pii_info, suffix_dedup

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def table(spark, texts, ids=None):
    ids = ids or range(len(texts))
    return spark.createDataFrame([(i, t, "en", "s", len(t or "")) for i, t in zip(ids, texts)], SCHEMA)


def sample(seed=1, n=30):
    rng = random.Random(seed)
    words = ["".join(rng.choice("abcdefghij") for _ in range(rng.randint(2, 7))) for _ in range(300)]
    base = [" ".join(rng.choice(words) for _ in range(rng.randint(8, 90))) for _ in range(n)]
    out = list(base)
    for t in base[:12]:
        w = t.split()
        w[rng.randrange(len(w))] = "changed"
        out.append(" ".join(w))
    return [*out, base[0], base[0], None, "", "one two", "ONE, two!", base[3] + "\n" + base[4], "z" * 700, "ä" * 150]


# --- suffix dedup


def test_suffix_sorter_against_brute_force(monkeypatch):
    rng = random.Random(3)
    for i in range(60):
        chars = rng.choice([2, 3, 9])
        text = np.array([rng.randint(1, chars) for _ in range(rng.randint(1, 120))] * rng.choice([1, 3]) + [0], np.uint16)
        monkeypatch.setattr(induced_sort, "BLOCK", rng.choice([3, 17, 1 << 16]))
        monkeypatch.setattr(induced_sort, "RUN", rng.choice([5, 40, 1 << 20]))
        order, common = induced_sort.sorted_suffixes(text, chars + 1, induced_sort.Scratch(tempfile.mkdtemp(), rng.choice([0, 64, 1 << 20])), 100)
        values = text.tolist()
        want = sorted(range(len(values)), key=lambda k: values[k:])
        assert order.tolist() == want
        assert common.tolist()[1:] == [next((k for k in range(100) if a + k >= len(values) or b + k >= len(values) or values[a + k] != values[b + k]), 100) for a, b in zip(want, want[1:])]


def test_suffix_sorter_beyond_its_memory(monkeypatch, tmp_path):
    """A text of 1.2 MB with arrays of 10 MB and more, sorted in blocks of a few kB: what is held at once stays far below either."""
    monkeypatch.setattr(induced_sort, "BLOCK", 4096)
    monkeypatch.setattr(induced_sort, "RUN", 4096)
    values = np.random.default_rng(1).integers(1, 40, 200_000)
    text = np.memmap(tmp_path / "text", np.uint16, "w+", shape=(600_001,))
    text[:200_000] = text[200_000:400_000] = values
    text[400_000:600_000] = values[::-1]
    text[600_000] = 0
    tracemalloc.start()
    order, common = induced_sort.sorted_suffixes(text, 40, induced_sort.Scratch(str(tmp_path), 0), 100)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 3_000_000
    seen = np.zeros(len(text), bool)
    seen[order] = True
    assert seen.all() and (common == 100).sum() >= 199_000
    at = np.random.default_rng(2).integers(1, len(text), 300)
    for i in at.tolist():
        a, b = text[order[i - 1] :][:101].tolist(), text[order[i] :][:101].tolist()
        assert a <= b and common[i] == next((k for k in range(100) if k >= min(len(a), len(b)) or a[k] != b[k]), 100)


def brute_removed(rows):
    seen, out = set(), []
    for key, text in sorted(rows, key=lambda r: r[0]):
        data = (text or "").encode()
        cover = bytearray(len(data))
        for i in range(len(data) - 99):
            piece = data[i : i + 100]
            if piece in seen:
                cover[i : i + 100] = b"\1" * 100
            seen.add(piece)
        kept = bytes(b for b, c in zip(data, cover) if not c)
        out.append((key, len(data), sum(cover), sum(1 for i, c in enumerate(cover) if c and (i == 0 or not cover[i - 1])), kept))
    return out


@pytest.mark.parametrize("hot,width", [(1 << 18, 8), (300, 8), (150, 60)])
def test_suffix_dedup(spark, monkeypatch, hot, width):
    monkeypatch.setattr(suffix_dedup, "HOT_BYTES", hot)
    monkeypatch.setattr(suffix_dedup, "TILE", width)
    texts = [*sample(), "ab" * 400, "xyz" * 70 + "ab" * 90]
    got = sorted((r["doc_id"], r["n_bytes"], r["n_removed"], r["n_spans"], bytes(r["kept"])) for r in suffix_dedup.remove_repeats(table(spark, texts)).collect())
    assert got == brute_removed(enumerate(texts))


def test_suffix_dedup_repeated_ids_and_empty(spark):
    rows = suffix_dedup.remove_repeats(table(spark, ["q" * 40 + "w" * 90, "q" * 40 + "w" * 90, "q" * 40 + "w" * 90], [5, 5, 9])).collect()
    assert sorted(r["n_removed"] for r in rows) == [0, 130, 130]
    assert suffix_dedup.remove_repeats(table(spark, ["x"]).limit(0)).count() == 0


def test_suffix_dedup_of_long_texts(spark, monkeypatch):
    """Windows of a few kB, a run of one byte and a passage that crosses windows."""
    from zoneroute.llm import arrow_text

    monkeypatch.setattr(arrow_text.pieces, "__defaults__", (4096, 0))
    rng = random.Random(8)
    long = "".join(rng.choice("abcdefgh ") for _ in range(30_000))
    texts = [long, "z" * 20_000, "new " + long[3_900:4_700] + " end", "é" * 9_000 + long[-300:]]
    got = sorted((r["doc_id"], r["n_bytes"], r["n_removed"], r["n_spans"], bytes(r["kept"])) for r in suffix_dedup.remove_repeats(table(spark, texts)).collect())
    assert got == brute_removed(enumerate(texts))


@pytest.mark.parametrize("ids", [[5, 5, 9], [None, None, 9]])
def test_suffix_dedup_keeps_one_of_repeated_rows(spark, ids):
    texts = ["q" * 40 + "w" * 90, "q" * 40 + "w" * 90, "e" * 120 + "r" * 50]
    rows = suffix_dedup.remove_repeats(table(spark, [*texts, texts[0], "short"], [*ids, 10, 5])).collect()
    assert sorted(r["n_removed"] for r in rows if r["n_bytes"] == 130 and r["doc_id"] != 10) == [0, 130]
    assert [r["n_removed"] for r in rows if r["doc_id"] == 10] == [130] and sum(bytes(r["kept"]) == texts[0].encode() for r in rows) == 1


# --- similarity join


def brute_links(texts):
    sets = []
    for t in texts:
        w = re.findall(r"[a-z0-9\x80-\U0010ffff]+", (t or "").lower())
        sets.append(frozenset(tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))) if w else frozenset())
    links, up = collections.Counter(), list(range(len(texts)))

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    for i in range(len(texts)):
        for j in range(i):
            if sets[i] and sets[j] and len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j]):
                links[i] += 1
                links[j] += 1
                a, b = root(i), root(j)
                up[max(a, b)] = min(a, b)
    return {i: (root(i), links[i]) for i in range(len(texts))}


@pytest.mark.parametrize("limit,block", [(48, 1024), (3, 4)])
def test_chosen_path(spark, monkeypatch, limit, block):
    monkeypatch.setattr(chosen_path, "BLOCK_RECORDS", block)
    texts = sample(2)
    many = texts[0].split()
    texts += [" ".join([*many, f"tail{i}"]) for i in range(12)]
    got = {r["doc_id"]: (r["class_id"], r["n_links"]) for r in chosen_path.join(table(spark, texts), limit=limit).collect()}
    assert got == brute_links(texts)


def test_chosen_path_empty_and_stage(spark):
    assert chosen_path.join(table(spark, ["a"]).limit(0)).count() == 0
    texts = sample(2)
    kept = {r["doc_id"] for r in chosen_path.one_of_each(table(spark, texts)).collect()}
    want = brute_links(texts)
    assert kept == {i for i, (c, _) in want.items() if i == c}
    again = chosen_path.one_of_each(table(spark, ["a b c d e f", "a b c d e f", "x"], [3, 3, 4]))
    assert sorted(r["doc_id"] for r in again.collect()) == [3, 4] and again.columns == [c.split()[0] for c in SCHEMA.split(", ")]


def test_chosen_path_without_ids(spark):
    """Links of sets none of whose rows has an id count, also in a clash of column names."""
    rng = random.Random(5)
    base = [f"w{rng.randrange(10**6)}" for _ in range(60)]
    texts = [" ".join(base), " ".join([*base, "tail"]), " ".join([*base, "end"]), "alone in the world", "alone in the world"]
    docs = table(spark, texts, [None, 7, 9, None, None]).withColumn("text_hash", F.lit("mine")).withColumn("Node", F.lit(1))
    got = {(r["doc_id"], r["class_id"], r["n_links"]) for r in chosen_path.join(docs).collect()}
    assert got == {(None, 7, 2), (7, 7, 2), (9, 7, 2), (None, None, 1)}
    kept = chosen_path.one_of_each(docs)
    assert kept.columns == docs.columns and sorted((r["doc_id"] or 0, r["text_hash"]) for r in kept.collect()) == [(0, "mine")] * 3 + [(7, "mine")]


def test_components(spark):
    edges = spark.createDataFrame([(1, 2), (3, 2), (5, 4), (9, 5), (7, 7)], "u long, v long")
    assert {r["node"]: r["root"] for r in components.components(edges).collect()} == {1: 1, 2: 1, 3: 1, 4: 4, 5: 4, 9: 4}


# --- sketches


def test_sketches_recover_differences():
    rng = random.Random(4)
    a = [rng.getrandbits(63) for _ in range(500)]
    for d in (0, 1, 7, 90, 400):
        b = a[d:] + [rng.getrandbits(63) for _ in range(d)]
        left = (np.array(a, np.uint64), np.array([0, len(a)]))
        right = (np.array(b, np.uint64), np.array([0, len(b)]))
        found = iblt.differences(left, np.array([0]), right, np.array([0]), np.array([8]))
        assert set(found[0][found[2] > 0].tolist()) == set(a[:d]) and set(found[0][found[2] < 0].tolist()) == set(b[len(a) - d :] if d else [])


def test_fingerprints(spark):
    rng = random.Random(12)
    long = " ".join("".join(rng.choice("abcdefghij") for _ in range(5)) for _ in range(2500))
    texts = [*sample(3), long, "start " + long, None]
    rows = {r["doc_id"]: r for r in iblt.fingerprint_neighbours(table(spark, texts)).collect()}
    assert len(rows) == len(texts)
    digests = lambda t: collections.Counter(iblt.paragraph_digests(pa.array([t], pa.large_string()))[0].tolist())
    by_text = collections.defaultdict(set)
    for i, t in enumerate(texts):
        r, t, following = rows[i], t or "", texts[i - 1] or ""
        half = len(t) // 2
        assert r["edited"] == t[: len(t) - half] + following[:half] and r["n_chars"] == len(t)
        by_text[t].add(r["fingerprint"])
        a, b, c = digests(t), digests(r["edited"]), digests(following)
        for near, other, x in (("near_edited", r["edited_fingerprint"], b), ("near_next", rows[(i - 1) % len(texts)]["fingerprint"], c)):
            union = sum((a | x).values())
            assert r[near] == pytest.approx(sum((a & x).values()) / union if union else 1.0)
            # the two strings alone give the likeness and the digests on either side
            only_a, only_b, like = iblt.compare(r["fingerprint"], other)
            assert like == pytest.approx(r[near]) and only_a == set((a - x).elements()) and only_b == set((x - a).elements())
        assert {v % 2**64 for v in r["lost"]} == set((a - b).elements()) and {v % 2**64 for v in r["gained"]} == set((b - a).elements())
    assert all(len(v) == 1 for v in by_text.values())
    # one word in front changes the first paragraph only
    n = len(texts)
    assert sum((digests(texts[n - 3]) - digests(texts[n - 2])).values()) <= 2
    assert iblt.fingerprint_neighbours(table(spark, ["only one"])).first()["near_next"] == 1.0
    assert iblt.fingerprint_neighbours(table(spark, ["a"]).limit(0)).count() == 0


def test_fingerprints_of_ties_and_missing_ids(spark):
    rows = iblt.fingerprint_neighbours(table(spark, ["b", "a", "c", "d", "a"], [4, 4, None, None, 4])).collect()
    assert [r["n_chars"] for r in rows] == [1] * 5 and sorted(str(r["doc_id"]) for r in rows) == ["4", "4", "4", "None", "None"]
    assert len({r["fingerprint"] for r in rows}) == 4


# --- language model


def words_of(t):
    return re.findall(r"[a-z0-9\x80-\U0010ffff]+", re.sub("[A-Z]", lambda m: m.group().lower(), t or ""))


def brute_scores(texts, corpus):
    """(words, summed logarithms) by the plain definition."""
    n = [collections.Counter() for _ in range(4)]
    held = [collections.Counter() for _ in range(4)]
    for t in corpus:
        x = ["", "", *words_of(t)]
        for i in range(2, len(x)):
            for k in (1, 2, 3):
                n[k][tuple(x[i - k + 1 : i + 1])] += 1
                held[k][tuple(x[i - k + 1 : i])] += 1

    def score(g):
        k = len(g)
        if n[k][g]:
            return math.log(n[k][g] / held[k][g[:-1]])
        return math.log(0.4) + score(g[1:]) if k > 1 else -math.log(held[1][()] + 1)

    out = []
    for t in texts:
        x = ["", "", *words_of(t)]
        out.append((len(x) - 2, sum(score(tuple(x[i - 2 : i + 1])) for i in range(2, len(x)))))
    return out


def test_backoff_scores(spark):
    texts = [*sample(5), "A b, a B! a b", "ünï cödé ünï", "the " * 5000]
    docs = table(spark, texts)
    want = brute_scores(texts, texts)
    for rows in (lm_backoff.backoff_scores(docs), lm_backoff.score_documents(docs, docs)):
        got = {r["doc_id"]: (r["n_words"], r["score"]) for r in rows.collect()}
        for i, (n, value) in enumerate(want):
            assert got[i][0] == n and got[i][1] == pytest.approx(value, abs=1e-6)


def test_backoff_sends_a_group_of_texts_once(spark, monkeypatch):
    """One row for each text and bucket grew with the buckets until it was one row a word; an n-gram now travels once a group."""
    texts = [*sample(5), "the cat sat " * 3000]
    docs = table(spark, texts)
    monkeypatch.setattr(lm_backoff, "GROUP_BYTES", 1000)
    want = brute_scores(texts, texts)
    got = {r["doc_id"]: (r["n_words"], r["score"]) for r in lm_backoff.backoff_scores(docs).collect()}
    for i, (n, value) in enumerate(want):
        assert got[i][0] == n and got[i][1] == pytest.approx(value, abs=1e-6)
    labels = np.arange(500)
    sent = lm_backoff._sent(labels)(pa.table({"_text": pa.array(texts), "g": pa.array([0] * len(texts), pa.int32())}))
    assert sent.num_rows <= len(labels) and sum(sent.column("n").to_pylist()) < sum(n for n, _ in want) / 2
    assert lm_backoff._opened(lm_backoff._packed(np.array([0, 1, (1 << 64) - 1], np.uint64)), 3).tolist() == [0, 1, (1 << 64) - 1]


def test_backoff_of_other_texts(spark):
    corpus = sample(5)
    others = ["one two three", "", None, corpus[0], " ".join(corpus[1].split()[::-1]), "never seen words at all"]
    got = {r["doc_id"]: (r["n_words"], r["score"]) for r in lm_backoff.score_documents(table(spark, others), table(spark, corpus)).collect()}
    for i, (n, value) in enumerate(brute_scores(others, corpus)):
        assert got[i][0] == n and got[i][1] == pytest.approx(value, abs=1e-6)


def test_backoff_repeated_rows(spark):
    rows = lm_backoff.backoff_scores(table(spark, ["abc abd", "abc abd", None, "abc", "abc"], [1, 1, 2, None, None])).collect()
    assert len(rows) == 5 and len({round(r["score"], 9) for r in rows if r["doc_id"] == 1}) == 1
    assert [r["score"] for r in rows if r["doc_id"] is None] == [pytest.approx(0.0)] * 2 and lm_backoff.backoff_scores(table(spark, ["a"]).limit(0)).count() == 0


def test_buckets_are_dealt_once(spark):
    """Rows alone in their bucket were dealt three times: to be counted, and to be joined with the small and the large buckets."""
    rows = spark.createDataFrame([(1, False, 10), (1, False, 11), (1, False, 11), (2, True, 10), (3, True, 12), (3, True, 12), (4, False, 7), (4, False, 9), (4, False, 8)], "bucket long, check boolean, node long")
    found = chosen_path._shared(rows)
    assert found._jdf.queryExecution().executedPlan().toString().count("Exchange") == 1
    assert sorted((r["bucket"], r["check"], r["node"], r["c"], r["first"], r["most"]) for r in found.collect()) == [(1, False, 10, 2, 10, 11), (1, False, 11, 2, 10, 11), (4, False, 7, 3, 7, 9), (4, False, 8, 3, 7, 9), (4, False, 9, 3, 7, 9)]


# --- decontamination


def items(spark, texts):
    return spark.createDataFrame(list(enumerate(texts)), "item_id long, text string")


def test_decontamination(spark, tmp_path):
    question = "When Ann had 20 apples and gave 7 apples to Jim, how many apples did Ann keep in 6 days?"
    docs = table(spark, [
        "zz yy xx. When Mia had 14 apples and gave 5 apples to Tom, how many apples did Mia keep in 3 days? qq",
        "zz yy xx. When Mia had 14 apples and gave 5 apples to Tom, how many apples did Zoe keep in 3 days? qq",
        "zz. When Mia had 14 apples and gave 5 apples to Tom.", None, "", "nothing here", "a short item indeed stands here", question + " " + question])
    bench = items(spark, [question, None, "", "short item indeed", question])
    got = {(r["doc_id"], r["item_id"]): r["changed"] for r in decontam.contaminated(docs, bench).collect()}
    assert got == {(0, 0): True, (0, 4): True, (5 + 1, 3): False, (7, 0): False, (7, 4): False}
    clash = docs.withColumn("text_hash", F.lit("mine"))
    bench.write.parquet(f"{tmp_path}/benchmark.parquet")
    kept = decontam.stage(spark, clash, str(tmp_path))
    assert kept.columns == clash.columns and {r["doc_id"] for r in kept.collect()} == {1, 2, 3, 4, 5}
    assert decontam.contaminated(docs.limit(0), bench).count() == 0
    assert decontam.contaminated(docs, bench.limit(0)).count() == 0


def test_decontamination_across_offsets_and_repeated_items(spark):
    """Halves of an item at two offsets add up only if they bind its values alike; each text of an item_id counts; items without id too."""
    item = "when the ship Ann left at 7 in the cold dark morning with red sails up and then the ship Ann came home at 9 with all sails down"
    cut = item.replace("with red", "zz with red")
    other = cut.replace("ship Ann came", "ship Zoe came")
    bench = spark.createDataFrame([(1, item), (1, "some very different words that stand here as an item too"), (None, "yet other words that nobody has for an item id")], "item_id long, text string")
    docs = table(spark, [cut, other, "so some very different words that stand here as an item too ok", "so yet other words that nobody has for an item id ok", None], [1, 2, 3, 4, None])
    got = {(r["doc_id"], r["item_id"]): (r["matched"], r["windows"]) for r in decontam.contaminated(docs, bench).collect()}
    assert got[(3, 1)][0] == got[(3, 1)][1] and (4, None) in got and (1, 1) in got
    assert (2, 1) not in got or got[(2, 1)][0] < got[(1, 1)][0]


def test_decontamination_of_opening_names_and_short_items(spark):
    sums = "Tom has 3 red apples. Anna has 5 green ones. Carl eats 2 of them. How many are left?"
    short, long = "What is the longest river there?", "Mark and Paul met at 7 near the old mill and Mark paid 9 coins for bread, butter, milk, salt and a long rope"
    docs = table(spark, [
        "x y. " + sums.replace("Tom", "Mia").replace("Anna", "Zoe").replace("Carl", "Ben").replace("3", "4"),
        "then he asked, What is the longest river there? and left",
        "then what is the longest river there? and left",
        long.replace("Mark", "Ann").replace("Paul", "Ann"),
        long[:-4].replace("Mark paid", "Luke paid") + "rope", "Bob can sing. The capital is far", "Tom stays"])
    found = {(r["doc_id"], r["item_id"]): r["changed"] for r in decontam.contaminated(docs, items(spark, [sums, short, long, "Paris"])).collect()}
    assert found == {(0, 0): True, (1, 1): False, (2, 1): False, (3, 2): True, (4, 2): True}


# --- personal data


def luhn(digits):
    total = 0
    for i, c in enumerate(reversed(digits)):
        v = int(c) * (2 if i % 2 else 1)
        total += v - 9 if v > 9 else v
    return total % 10 == 0


PLAIN = {
    "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+",
    "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)",
    "card": r"[0-9]([\x20-]?[0-9])+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}


def brute_spans(text):
    out = []
    for kind, pattern in PLAIN.items():
        for m in re.finditer(pattern, text or ""):
            digits = re.sub("[^0-9]", "", m.group())
            good = {"email": True, "ip": kind == "ip" and all(int(p) <= 255 for p in m.group().split(".")), "card": 13 <= len(digits) <= 19 and luhn(digits), "phone": 9 <= len(digits) <= 15}[kind]
            if good:
                out.append(f"{kind}:{m.start()}:{m.end()}")
    return out


def test_base_spans(spark):
    rng = random.Random(6)
    alphabet = ["a", "b@", "@", ".", "-", "+", " ", "12", "4", "255", "256", "1.2.3.4", "+1 (555) 555-1234", "4111 1111 1111 1111", "x@y.z", "_", "%", "(", ")", "é", "🙂", "\n"]
    texts = ["".join(rng.choice(alphabet) for _ in range(rng.randint(0, 40))) for _ in range(150)] + [None, "", "1 " * 9000, "7" * 20000, "a" * 20000, "a.b@c.d_e@f.g"]
    found = pii_info.all_spans(table(spark, texts))
    got = {r["doc_id"]: [f"{k}:{s['start']}:{s['end']}" for k in pii_info.KINDS for s in r[k]] for r in found.collect()}
    for i, t in enumerate(texts):
        assert got[i] == brute_spans(t), t


def test_disclosing_terms_and_sanitised_text(spark):
    texts = [f"filler{i} words here about nothing special at all number{i}" for i in range(40)]
    texts += ["agent Zorblax wrote from zor@lax.org today", "later Zorblax used zor@lax.org again here", "words here 10.0.0.1 here words"]
    docs = table(spark, texts)
    spans = {r["doc_id"]: {s["match"] for s in r["terms"]} for r in pii_info.all_spans(docs).collect()}
    assert "Zorblax" in spans[40] and "Zorblax" in spans[41] and not spans[42] and "here" not in spans[41]
    clean = {r["doc_id"]: r for r in pii_info.sanitise(docs).collect()}
    assert "zor@lax.org" not in clean[40]["text"] and "Zorblax" not in clean[40]["text"] and "[EMAIL]" in clean[40]["text"]
    assert clean[42]["text"] == "words here [IP] here words" and clean[42]["n_chars"] == len(clean[42]["text"])
    assert clean[0]["text"] == texts[0]
    assert pii_info.sanitise(docs.limit(0)).count() == 0
    clash = docs.withColumns({n: F.lit(1) for n in ("_h", "_cover", "_d", "_t", "told", "pii_hash", "text_hash")})
    assert {r["doc_id"]: r["text"] for r in pii_info.sanitise(clash).collect()} == {i: r["text"] for i, r in clean.items()}


def brute_disclosures(texts):
    """Marked terms of each text: pointwise mutual information over the entity's information, by counting documents."""
    def entities(t):
        out = set()
        for kind, start, end in (s.split(":") for s in brute_spans(t)):
            m = t[int(start) : int(end)]
            out.add((kind, m.lower() if kind == "email" else m if kind == "ip" else re.sub("[^0-9]", "", m)))
        return out

    words = [{w for w in re.split(r"[\W_]+", (t or "").lower()) if len(w) >= 3} for t in texts]
    outside = []
    for t in texts:
        spans = [tuple(map(int, s.split(":")[1:])) for s in brute_spans(t)]
        outside.append([m for m in re.finditer(r"[^\W_]{3,}", t or "") if not any(a < m.end() and m.start() < b for a, b in spans)])
    held = [entities(t) for t in texts]
    n, out = len(texts), [set() for _ in texts]
    df = collections.Counter(w for s in words for w in s)
    de = collections.Counter(e for s in held for e in s)
    co = collections.Counter((w, e) for s, o in zip(held, outside) for e in s for w in {m.group().lower() for m in o})
    strong = {(w, e) for (w, e), c in co.items() if c >= 2 and de[e] >= 2 and n > de[e] and math.log(n * c / (df[w] * de[e])) / math.log(n / de[e]) >= 0.6}
    for i, (s, o) in enumerate(zip(held, outside)):
        out[i] = {(m.start(), m.group()) for m in o if any((m.group().lower(), e) in strong for e in s)}
    return out


def test_disclosures_against_brute_force(spark):
    rng = random.Random(11)
    names, mails = [f"Person{chr(97 + i)}" for i in range(8)], [f"p{i}@host{i}.org" for i in range(8)]
    texts = []
    for i in range(120):
        k = rng.randrange(8)
        t = [rng.choice(["filler", "common", "words", "other", "things"]) for _ in range(rng.randint(2, 9))]
        if rng.random() < 0.5:
            t += [names[k] if rng.random() < 0.8 else rng.choice(names), mails[k]] + ([f"+1 555 000 {1000 + k}"] if rng.random() < 0.3 else [])
        rng.shuffle(t)
        texts.append(" ".join(t))
    texts += [None, "", texts[0], "Éva " + mails[0]]
    got = {r["doc_id"]: {(s["start"], s["match"]) for s in r["terms"]} for r in pii_info.all_spans(table(spark, texts)).collect()}
    want = brute_disclosures(texts)
    assert got == dict(enumerate(want)) and any(want)


def test_disclosing_terms_anywhere_in_the_documents(spark):
    texts = [f"filler{i} words here about nothing special at all number{i}" for i in range(40)]
    far = "words here about nothing special " * 4
    texts += [f"Zorblax {far} zor@lax.org {far} Quibbly zorblax", f"Quibbly {far * 9} zor@lax.org {far} Zorblax", *["plain template Murkle by mur@kle.org here"] * 3]
    docs = table(spark, texts)
    spans = {r["doc_id"]: [(s["start"], s["match"]) for s in r["terms"]] for r in pii_info.all_spans(docs).collect()}
    for i in (40, 41):
        want = [(m.start(), m.group()) for m in re.finditer("zorblax|quibbly", texts[i], re.I)]
        assert spans[i] == want and len(want) == (3 if i == 40 else 2)
    assert all("Murkle" in {m for _, m in spans[i]} for i in (42, 43, 44)) and not spans[0]
    clean = {r["doc_id"]: r["text"] for r in pii_info.sanitise(docs).collect()}
    assert not any(re.search("zorblax|quibbly|murkle", t, re.I) for t in clean.values())


def test_many_spans(spark):
    text = "ab abc, äbcd - 12345 " * 333
    got = spark.createDataFrame([(text,), ("",), ("ab",)], "text string").select(pii_info.spans_of(pii_info.F.col("text"), pii_info._TERM).alias("s")).collect()
    assert [(x["start"], x["end"], x["match"]) for x in got[0]["s"]] == [(m.start(), m.end(), m.group()) for m in re.finditer(r"\w{3,}", text)]
    assert got[1]["s"] == [] and got[2]["s"] == []


def test_digest_contract(spark, tiny):
    row = pii_info.op9_pii_info(spark, tiny).filter("n_email + n_ip + n_card + n_phone = 0").first()
    assert row["base_sha256"] == hashlib.sha256(b"").hexdigest()


def test_small_sketches_estimate_likeness():
    """32 bytes a record; equal coordinates count, chance agreement of two bits does not."""
    from zoneroute.llm import chosen_path

    rng = np.random.default_rng(5)
    a = rng.integers(0, 1 << 32, (400, chosen_path.COORDINATES), np.uint32)
    b = a.copy()
    b[:, : chosen_path.COORDINATES // 4] = rng.integers(0, 1 << 32, (400, chosen_path.COORDINATES // 4), np.uint32)
    x, y = chosen_path.small_sketches(a), chosen_path.small_sketches(b)
    assert x[0].nbytes == chosen_path.COORDINATES // 4 and (chosen_path.likeness(x, x) == 1).all()
    share = chosen_path.likeness(x, y)
    assert abs(share.mean() - 0.75) < 0.01 and share.min() > 0.55
    assert abs(chosen_path.likeness(x, x[::-1]).mean()) < 0.02


def test_a_record_meets_a_first_record_once():
    """A large group's record stands once for all nodes with the same first record: one link out of three nodes."""
    import pyarrow as pa

    from zoneroute.llm import chosen_path

    sketch = np.arange(chosen_path.COORDINATES, dtype=np.uint32)[None]
    mini = chosen_path.small_sketches(sketch)[0].tobytes()
    rows = pa.RecordBatch.from_pydict({"buckets": [[11, 12, 13]], "check": [False], "node": [2], "first": [1], "sketch": [sketch.tobytes()], "mini": [mini], "first_mini": [mini]})
    assert [r for b in chosen_path._settle([rows]) for r in b.to_pylist()] == [{"bucket": None, "check": False, "node": 2, "first": 1}]


def test_nodes_of_one_cluster_go_no_further(spark):
    """Records 1 to 4 are tied by chains of first records in the other runs only; a node that holds a fifth one goes on."""
    links = spark.createDataFrame([(1, 2, False), (1, 3, False), (3, 4, False)], "u long, v long, check boolean")
    ties = chosen_path._tied(links)
    assert {(r["node"], r["tie"]) for r in ties.collect()} == {(1, 1), (2, 1), (3, 1), (4, 1)}
    nodes = {10: ((1, 2, 4), False), 11: ((2, 4, 5), False), 12: ((2, 4), True), 13: ((5, 6), False)}
    rows = spark.createDataFrame([(b, check, n) for b, (held, check) in nodes.items() for n in held], "bucket long, check boolean, node long")
    assert {(r["bucket"], r["node"], r["c"]) for r in chosen_path._shared(rows, ties).collect()} == {(11, 2, 3), (11, 4, 3), (11, 5, 3), (12, 2, 2), (12, 4, 2), (13, 5, 2), (13, 6, 2)}
    assert chosen_path._shared(rows).count() == 10
