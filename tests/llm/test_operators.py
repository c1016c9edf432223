"""The text operators against brute force, round trips and held-out accuracy, and on hard inputs."""

import hashlib
import random
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from contrast_lattice.llm import ann, components, jaccard_join, language_id, mixing, packing, pii, quality_classifier, quality_rules, registry, sharding, suffix_dedup, textstats
from contrast_lattice.llm.common import held_out, table

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def docs_of(spark, texts, lang="en"):
    rows = [(i, t, lang, "s", len(t or "")) for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, DOCS)


HARD = [None, "", "   \n\t ", "word", "a b c d", "a b c d e f", "Same text here for all of us to read.", "Same text here for all of us to read.", "x" * 30_000, "one two three four five six seven " * 900, "tab\x0bsep\x0cform\x85nel nbsp", "😀 ünï ßß", "\n\n\n", "Same text here for all of us to read."]


@pytest.fixture(scope="module")
def documents(spark, sf):
    return {r["doc_id"]: r["text"] for r in table(spark, sf, "documents").collect()}


# 1 sharding


def test_shards_are_minimal_and_whole(spark, sf, documents):
    rows = registry.queries()["op1_sharding"](spark, sf).collect()
    assert sorted(r["doc_id"] for r in rows) == sorted(documents)
    groups, loads = defaultdict(set), Counter()
    for r in rows:
        raw = documents[r["doc_id"]].encode()
        assert r["size"] == len(raw) + 16 and r["text_crc32"] == zlib.crc32(raw) and r["law"] == "bytes" and r["grown_shard"] is None
        groups[raw].add(r["shard"])
        loads[r["shard"]] += r["size"]
    assert all(len(s) == 1 for s in groups.values()) and set(loads) <= set(range(40))
    by_text = Counter()
    for raw in documents.values():
        by_text[raw] += len(raw.encode()) + 16
    sizes = sorted(by_text.values(), reverse=True)
    assert max(loads.values()) <= brute_capacity(sizes, 40)
    slots = defaultdict(list)
    for r in rows:
        slots[r["shard"]].append(r["slot"])
    assert all(sorted(s) == list(range(len(s))) for s in slots.values())


def brute_capacity(sizes, shards):
    def need(c):
        n, room = 1, c
        for s in sizes:
            if s > room:
                n, room = n + 1, c
            room -= s
        return n

    low, high = max(sizes), sum(sizes)
    while low < high:
        mid = (low + high) // 2
        low, high = (low, mid) if need(mid) <= shards else (mid + 1, high)
    return low


@pytest.mark.parametrize("seed", range(6))
def test_cuts_against_a_plain_walk(seed):
    r = random.Random(seed)
    sizes = sorted([r.choice([1, 5, 7, 16, 40, 300 if seed % 2 else 8]) for _ in range(60)], reverse=True)
    runs = sorted(Counter(sizes).items(), reverse=True)
    a, b = np.array([x for x, _ in runs]), np.array([x for _, x in runs])
    assert sharding.least_capacity(a, b, 7) == brute_capacity(sizes, 7)
    load, taken = Counter(), Counter()
    for shard, run, take in sharding.cut_points(a, b, 7):
        load[shard] += int(a[run]) * take
        taken[run] += take
    assert max(load.values()) <= brute_capacity(sizes, 7) and max(load) < 7 and all(taken[i] == n for i, n in enumerate(b.tolist()))


def test_shards_of_hard_texts(spark):
    rows = sharding.number_slots(sharding.assign_shards(docs_of(spark, HARD), 3)).collect()
    assert len(rows) == len(HARD) and len({r["shard"] for r in rows if r["digest"] == hashlib.md5(HARD[6].encode()).hexdigest()}) == 1
    assert sharding.assign_shards(docs_of(spark, []), 3).count() == 0


# 2 language


def test_language_accuracy_held_out(spark):
    rows = registry.queries()["op2_language_id"](spark, "/root/testdata/sf0.01").collect()
    lang = {r["doc_id"]: r["lang"] for r in table(spark, "/root/testdata/sf0.01", "documents").collect()}
    fold = [r for r in rows if r["held_out"]]
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 3 == 1) for r in rows)
    assert sum(r["lang_pred"] == lang[r["doc_id"]] for r in fold) / len(fold) > 0.97
    assert all(0 <= r["score"] <= 1 for r in rows) and sum(r["rejected"] for r in rows) <= len(rows) * 0.005


def test_language_model_is_a_distribution():
    """Interpolated probabilities of all continuations of a known context sum to one, less the unseen letter's share."""
    model = language_id.train([("aa", "abab abba baab"), ("aa", "ab ba abb"), ("bb", "cdcd dccd"), ("aa", "aab bba")])
    assert model.languages == ["aa", "bb"] and all((np.diff(k.astype(object)) > 0).all() for k in model.keys)
    names, score, bits, rejected = model.classify(["abab", "cdcd", "", None, "123 !", "zzzzqqqq" * 9])
    assert names[:2] == ["aa", "bb"] and names[2:5] == ["und"] * 3 and rejected[2:5].all()
    unigram = np.exp2(model.log_p[0][:, 0]).sum()
    assert 0.9 < unigram <= 1.001
    assert language_id.train([]).classify(["abc"])[0] == ["und"]


def test_language_of_hard_texts(spark):
    model = language_id.train([("en", "the cat and the dog " * 5), ("en", "this and that"), ("en", "of the"), ("fr", "le chat et la souris " * 5), ("fr", "les"), ("fr", "une")])
    found = {r["doc_id"]: r for r in language_id.identify(docs_of(spark, HARD), model).collect()}
    assert len(found) == len(HARD) and all(found[i]["lang_pred"] == "und" and found[i]["score"] == 0 for i in (0, 1, 2, 12))
    assert language_id.fit_language_model(docs_of(spark, [])).languages == []


def plain_kneser_ney(texts_by_language):
    """Interpolated Kneser-Ney by dictionaries of tuples: (language, text) -> bits per letter."""
    order = language_id.ORDER
    stream = lambda t: tuple(language_id.letters([t])[0].tolist())
    fit = {lang: [stream(t) for i, t in enumerate(ts) if i % 3 != 2] for lang, ts in texts_by_language.items()}
    grams = {lang: [Counter(s[i : i + n] for s in ss for i in range(len(s) - n + 1)) for n in range(1, order + 1)] for lang, ss in fit.items()}
    union = [set().union(*(g[n] for g in grams.values())) for n in range(order)]
    size, p, back = max(len(union[0]) + 1, 2), {}, {}
    for lang, own in grams.items():
        c = {order: dict(own[order - 1])}
        for n in range(1, order):
            seen = Counter(g[1:] for g in own[n])
            c[n] = {g: seen[g] or 1 for g in own[n - 1]}
        for n in range(1, order + 1):
            ones, twos = (sum(v == k for v in c[n].values()) for k in (1, 2))
            d = min(max(ones / (ones + 2 * twos) if ones + twos else 0.5, 0.1), 0.9)
            total, kinds = Counter(), Counter()
            for g, v in c[n].items():
                total[g[:-1]] += v
                kinds[g[:-1]] += 1
            weight = lambda x, n=n, d=d, total=total, kinds=kinds: (max(d * kinds[x] / total[x], 1e-3) if n == 1 else d * kinds[x] / total[x]) if total[x] else 1.0
            for g in union[n - 1]:
                lower = 1 / size if n == 1 else p[lang, g[1:]]
                p[lang, g] = (max(c[n].get(g, 0) - d, 0) / total[g[:-1]] if g in c[n] else 0) + weight(g[:-1]) * lower
            if n > 1:
                back.update({(lang, x): weight(x) for x in union[n - 2]})

    def bits(lang, text):
        s, lost = stream(text), 0.0
        for i in range(len(s)):
            for n in range(order, 0, -1):
                g = s[i - n + 1 : i + 1] if i >= n - 1 else None
                if g in union[n - 1]:
                    lost -= np.log2(p[lang, g])
                    break
                context = s[i - n + 1 : i] if n > 1 and i >= n - 1 else None
                if n > 1 and context in union[n - 2]:
                    lost -= np.log2(back[lang, context])
            else:
                lost += np.log2(size * 1000)
        return lost / len(s)

    return bits


def test_language_model_against_plain_counts():
    r = random.Random(8)
    speak = lambda letters_, n: " ".join("".join(r.choice(letters_) for _ in range(r.randint(1, 6))) for _ in range(n))
    texts = {lang: [speak(alphabet, 30) for _ in range(9)] for lang, alphabet in (("p", "aabcde"), ("q", "cdefgh"))}
    model = language_id.train([(lang, t) for lang, ts in texts.items() for t in ts])
    bits = plain_kneser_ney(texts)
    for text in [speak("abcdefgh", 12), texts["p"][2], "xyz abc", texts["q"][0]]:
        got, beside = model.entropy([text])[0][0], model.entropy([texts["p"][1], text])[0][1]
        assert np.allclose(got, beside)  # whatever else is scored with it
        assert np.allclose(got, [bits(lang, text) for lang in model.languages], atol=1e-3), text


# 3 nearest neighbours


def test_neighbours_recall_and_scores(spark, sf):
    rows = registry.queries()["op3_nearest_neighbours"](spark, sf).collect()
    data = {r["vec_id"]: np.array(r["embedding"], dtype=np.float64) for r in table(spark, sf, "embeddings").collect()}
    ids = np.array(sorted(data))
    x = np.array([data[i] for i in ids])
    unit = x / np.linalg.norm(x, axis=1, keepdims=True)
    lists, hit = defaultdict(list), 0
    for r in sorted(rows, key=lambda r: r["rank"]):
        lists[r["query_id"]].append(r)
    assert set(lists) == {i for i in data if i % 50 == 0}
    for q, found in lists.items():
        s = unit @ unit[np.searchsorted(ids, q)]
        assert [r["rank"] for r in found] == [1, 2, 3, 4, 5] and all(abs(r["score"] - s[np.searchsorted(ids, r["vec_id"])]) < 1e-12 for r in found)
        s[np.searchsorted(ids, q)] = -9
        hit += len({ids[i] for i in np.argsort(-s)[:5]} & {r["vec_id"] for r in found})
    assert hit / (5 * len(lists)) >= 0.9


def test_index_visits_a_lesser_share_of_more_rows():
    r = np.random.default_rng(12)
    centres = r.standard_normal((4000, 16))
    shares = []
    for rows in (1000, 60_000):
        x = centres[r.integers(0, len(centres), rows)] + 0.05 * r.standard_normal((rows, 16))
        unit = ann.unit_rows(x)
        asked, sample = np.arange(100), x[:1000]
        score = unit[asked] @ unit.T
        score[asked, asked] = -9
        best = np.argsort(-score, axis=1)[:, :5]
        index = ann.fit_index(sample, x[asked], x[best], rows)
        # brute force over bucket keys: what is reached and what is visited
        own, probes = index.keys(index.slots(unit)[0]), index.probe_keys(unit[asked])
        visited = np.array([[np.isin(own[t], probes[t, q]) for q in asked] for t in range(len(own))])
        reached = visited.any(axis=0)[asked[:, None], best].mean()
        assert reached >= 0.95
        shares.append(visited.sum(axis=0).mean() / rows)
    assert shares[1] < shares[0] / 2, shares


def test_neighbours_of_hard_vectors(spark):
    rows = [(0, [1.0, 0.0]), (1, [1.0, 0.0]), (2, [2.0, 0.0]), (3, [0.0, 1.0]), (4, None), (5, [0.0, 0.0]), (6, [float("nan"), 1.0]), (7, [None, 1.0]), (8, [1.0]), (50, [1.0, 1.0])]
    rows += [(100 + i, [1.0, 0.0]) for i in range(40)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").withColumn("bucket", F.lit("clash"))
    got = defaultdict(list)
    for r in ann.search(df, F.col("vec_id") % 50 == 0, 3).orderBy("query_id", "rank").collect():
        got[r["query_id"]].append((r["vec_id"], r["score"]))
    assert got[0] == [(1, 1.0), (2, 1.0), (100, 1.0)] and got[100] == [(0, 1.0), (1, 1.0), (2, 1.0)]
    assert [v for v, _ in got[50]] == [0, 1, 2] and got[50][0][1] == pytest.approx(2**-0.5)
    two = spark.createDataFrame([(0, [1.0, 0.0]), (1, [0.0, 1.0])], "vec_id long, embedding array<double>")
    assert [(r["query_id"], r["vec_id"]) for r in ann.search(two, F.col("vec_id") == 0).collect()] == [(0, 1)]
    assert ann.search(two.where("false"), F.lit(True)).count() == 0


def test_repeated_rows_leave_room_for_other_ids(spark):
    rows = [(1, [1.0, 0.0])] * 8 + [(2, [1.0, 0.0]), (3, [1.0, 0.0]), (0, [1.0, 1.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    found = ann.search(df, F.col("vec_id") == 0, 3).orderBy("rank").collect()
    assert [r["vec_id"] for r in found] == [1, 2, 3]


# 4 and 9 quality


def plain_stats(t):
    t = t or ""
    words = [w for w in "".join(" " if c in " \t\n\x0b\x0c\r" else c for c in t).split(" ") if w]
    windows = Counter(zip(words, words[1:], words[2:]))
    hit = {i + j for i, w in enumerate(zip(words, words[1:], words[2:])) if windows[w] > 1 for j in range(3)}
    seen, dup = set(), 0
    for line in t.split("\n"):
        if any(c not in " \t\n\x0b\x0c\r" for c in line):
            dup += line in seen
            seen.add(line)
    return len(words), sum(map(len, words)), sum(c in "#*$%&|<>" for c in t), dup, len(hit)


def test_statistics_against_plain_code(documents):
    for t in [*documents.values(), *HARD, "a b a b a b", "l\nl\n \nl", "a b c a b c"]:
        assert textstats.stats_of(t)[:5] == plain_stats(t)


def test_rules_keep_good_documents(spark):
    sf = "/root/testdata/sf0.01"
    found = {r["doc_id"]: r for r in registry.queries()["op4_quality_rules"](spark, sf).collect()}
    texts = {r["doc_id"]: r["text"] for r in table(spark, sf, "documents").collect()}
    marks = {r["doc_id"]: r["quality"] for r in table(spark, sf, "labels").collect()}
    for i, r in found.items():
        n, _, _, _, repeat = plain_stats(texts[i])
        assert r["base_failed"] == (n < 50 or 100 * repeat > 50 * n) and not (r["base_failed"] and r["kept"])
    passed = {q: [found[i]["kept"] for i in marks if marks[i] == q and not found[i]["base_failed"]] for q in (0, 1)}
    assert np.mean(passed[1]) > 0.97 and np.mean(passed[0]) < 0.2


def test_rules_without_labels_and_on_hard_texts(spark):
    found = quality_rules.judge(docs_of(spark, HARD), None)
    assert found.count() == len(HARD) and quality_rules.judge(docs_of(spark, []), None).count() == 0
    forest = quality_rules.IsolationForest.grow(np.random.default_rng(1).normal(size=(300, 2)))
    scores = forest.score(np.array([[0.0, 0.0], [9.0, 9.0]]))
    assert scores[1] > scores[0] and ((scores > 0) & (scores < 1)).all()


def test_rules_are_calibrated_on_every_labelled_row(spark, monkeypatch):
    """The cut is the quantile of all labelled rows, and trees draw from all rows, however many there are."""
    monkeypatch.setattr(quality_rules, "CALIBRATION_ROWS", 60, raising=False)
    monkeypatch.setattr(quality_rules, "GROW_ROWS", 60, raising=False)
    r = random.Random(12)
    texts = [" ".join(r.choice(["alpha", "beta", "gamma", "delta", "#", "a|b"][: 6 if i % 5 == 0 else 4]) + str(r.randrange(400)) for _ in range(r.randrange(52, 90))) for i in range(600)]
    marks = spark.createDataFrame([(i, 0 if i % 5 == 0 else 1) for i in range(600)], "doc_id long, quality int")
    for labels, least in ((marks, 64), (marks, 10_000), (None, 64)):
        monkeypatch.setattr(quality_rules, "LEAST_GOOD", least)
        judged = quality_rules.judge(docs_of(spark, texts).repartition(3), labels, max_false=0.02)
        rows = [x for x in judged.withColumn("grows", F.pmod(F.xxhash64("doc_id", F.lit("grows")), F.lit(2)) == 0).collect() if not x["base_failed"]]
        good = [x["anomaly"] for x in rows if x["doc_id"] % 5 and not (x["grows"] and least == 64)]
        bad = [x["anomaly"] for x in rows if x["doc_id"] % 5 == 0]
        low = np.quantile(good, 0.98, method="higher")
        cut = np.quantile([x["anomaly"] for x in rows], 0.995) + 1e-9 if labels is None else max(low + 1e-9, (low + np.quantile(bad, 0.02)) / 2)
        assert len(rows) > 500 and [x["kept"] for x in rows] == [x["anomaly"] < cut for x in rows]


def test_trees_draw_from_all_rows(spark):
    made = [(i, [float(i)] * len(textstats.FEATURES)) for i in range(3000)]
    draws = quality_rules.tree_draws(spark.createDataFrame(made, "doc_id long, features array<double>").repartition(7), 3000, "doc_id")
    assert len(draws) == quality_rules.TREES and all(len({*d[:, 0]}) == len(d) == quality_rules.SUBSAMPLE for d in draws)
    assert len({x for d in draws for x in d[:, 0]}) > 2990


def test_classifier_held_out(spark):
    sf = "/root/testdata/sf0.01"
    found = {r["doc_id"]: r for r in registry.queries()["op9_quality_classifier"](spark, sf).collect()}
    marks = {r["doc_id"]: r["quality"] for r in table(spark, sf, "labels").collect()}
    fold = [(found[i], q) for i, q in marks.items() if found[i]["held_out"]]
    assert np.mean([r["predicted"] == q for r, q in fold]) > 0.95 and all(0 <= r["score"] <= 1 and r["predicted"] == (r["score"] >= 0.5) for r in found.values())


def test_discriminant_against_direct_densities():
    rng = np.random.default_rng(2)
    x, y = rng.normal(size=(400, 3)), rng.integers(0, 2, 400)
    x[y == 1] += [1, 0, -1]
    moments = [np.array([f(x[y == k]) for k in (0, 1)]) for f in (len, lambda v: v.sum(axis=0), lambda v: v.T @ v)]
    d = quality_classifier.Discriminant.fit(moments[0].astype(float), *moments[1:], pooled_share=0, ridge=0)
    covs = [np.cov(x[y == k].T, bias=True) for k in (0, 1)]
    pooled = sum(len(x[y == k]) * covs[k] for k in (0, 1)) / 400
    logs = []
    for k in (0, 1):
        share = 3 / (y == k).sum()
        c = (1 - share) * covs[k] + share * pooled + 1e-9 * np.eye(3)
        z = x - x[y == k].mean(axis=0)
        logs.append(np.log((y == k).mean()) - 0.5 * (np.linalg.slogdet(c)[1] + np.einsum("ij,jk,ik->i", z, np.linalg.inv(c), z)))
    assert np.allclose(d.score(x), 1 / (1 + np.exp(logs[0] - logs[1])))
    none = quality_classifier.Discriminant.fit(np.array([0.0, 5.0]), np.zeros((2, 3)), np.zeros((2, 3, 3)))
    assert (none.score(x) == 1).all()


def test_classifier_on_hard_texts(spark):
    labels = spark.createDataFrame([(3, 1, 0), (None, 0, 1), (99, 0, 0)], "doc_id long, quality int, toxic int")
    rows = quality_classifier.score_quality(docs_of(spark, HARD), labels).collect()
    assert len(rows) == len(HARD) and all(0 <= r["score"] <= 1 for r in rows)


# 5 repeated strings


def plain_removal(texts, length):
    seen, out = set(), []
    for t in texts:
        b = (t or "").encode()
        gone = np.zeros(len(b), dtype=bool)
        for s in range(len(b) - length + 1):
            if b[s : s + length] in seen:
                gone[s : s + length] = True
            seen.add(b[s : s + length])
        kept = bytes(np.frombuffer(b, np.uint8)[~gone])
        out.append((len(b), int(gone.sum()), int((np.diff(gone.astype(int), prepend=0) == 1).sum()), hashlib.sha256(kept).hexdigest()))
    return out


def test_repeats_against_all_windows(spark):
    r = random.Random(4)
    word = lambda: "".join(r.choice("abcdefgh") for _ in range(r.randint(1, 9)))
    prose = lambda n: " ".join(word() for _ in range(n))
    shared, other = prose(40), prose(25)
    texts = [prose(60), shared, f"{prose(5)} {shared} {prose(9)}", f"{shared[30:180]}{prose(20)}", None, "", "short", "z" * 350, f"{prose(3)}{other}{prose(3)}", f"{other[:120]}{prose(8)}{other}", shared, f"é{shared}é", "ab" * 200, prose(700)]
    texts += [texts[0], texts[13] + prose(3), "z" * 99, "z" * 100]
    docs = docs_of(spark, texts).repartition(3, "doc_id")
    for block, hot in ((600, 4096), (600, 2), (3000, 4096), (3000, 2), (8_000_000, 4096), (8_000_000, 2)):  # many blocks, a few, one; triggers in one place or spread
        suffix_dedup.BLOCK_BYTES, rows = block, suffix_dedup.remove_repeats
        made = suffix_dedup.into_blocks
        suffix_dedup.into_blocks = lambda d, block=block, made=made: made(d, block)
        try:
            got = {x["doc_id"]: x for x in rows(docs, with_spans=True, hot=hot).collect()}
        finally:
            suffix_dedup.into_blocks = made
        want = plain_removal(texts, 100)
        assert [(got[i]["n_bytes"], got[i]["n_removed"], got[i]["n_spans"], got[i]["kept_sha256"]) for i in range(len(texts))] == want, (block, hot)
        assert all(sum(b - a for a, b in zip(x["spans"][::2], x["spans"][1::2])) == x["n_removed"] for x in got.values())
    assert suffix_dedup.remove_repeats(docs_of(spark, [])).count() == 0


def test_suffix_array_is_in_byte_order():
    r = np.random.default_rng(8)
    for letters, n in ((2, 900), (250, 600), (1, 400)):
        text = r.integers(0, letters, n).astype(np.uint8)
        text[n // 2 : n // 2 + 150] = text[:150]
        at = np.arange(n - 99)
        order, same = suffix_dedup.suffix_array(text, at)
        strings = [text[i : i + 100].tobytes() for i in at]
        want = sorted(at.tolist(), key=lambda i: (strings[i], i))
        assert order.tolist() == want
        assert same.tolist() == [j > 0 and strings[want[j]] == strings[want[j - 1]] for j in range(len(want))]


def test_repeats_of_the_table(spark, sf, documents):
    got = {r["doc_id"]: r for r in registry.queries()["op5_suffix_dedup"](spark, sf).collect()}
    ids = sorted(documents)
    for i, want in zip(ids, plain_removal([documents[i] for i in ids], 100)):
        assert (got[i]["n_bytes"], got[i]["n_removed"], got[i]["n_spans"], got[i]["kept_sha256"]) == want


# 6 personal data


def test_base_spans_against_the_patterns():
    import re

    parts = ["a@b.co", "x.y+z@mail-1.example.com.", "@@a@b.c", "1.2.3.4", "256.1.1.1", "1.2.3.4.5", "4111 1111 1111 1111", "4111111111111112", "+1 (017) 555-7713", "+1", "+12 34", "99-99-99", "é@ü.de", "a@b", "a@b.c@d.e", "00000000001.2.3.4", " ", "12", "..", "+49 (0) 30-123456 7."]
    r = random.Random(9)
    for _ in range(400):
        t = "".join(r.choice(parts) + r.choice(["", " ", ",", "x"]) for _ in range(r.randint(1, 8)))
        want = {"email": [m.span() for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", t)], "ip": [m.span() for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", t) if all(int(x) <= 255 for x in m[0].split("."))], "card": [], "phone": []}
        for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", t):
            d = re.sub("[ -]", "", m[0])
            if 13 <= len(d) <= 19 and pii.luhn(d):
                want["card"].append(m.span())
        want["phone"] = [m.span() for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", t) if 9 <= len(re.sub("[^0-9]", "", m[0])) <= 15]
        assert pii.base_spans(t) == want, t


def test_secrets_are_found_and_prose_is_left(spark):
    rows = registry.queries()["op6_pii"](spark, "/root/testdata/sf0.01").collect()
    texts = {r["doc_id"]: r["text"] for r in table(spark, "/root/testdata/sf0.01", "documents").collect()}
    secrets = found = 0
    for r in rows:
        spans = [s.split(":") for s in r["spans"].split(",")] if r["spans"] else []
        secrets += texts[r["doc_id"]].count('token = "')
        found += sum(k == "secret" for k, _, _ in spans)
        base = ",".join(":".join(s) for s in spans if s[0] in pii.BASE_KINDS)
        assert r["base_sha256"] == hashlib.sha256(base.encode()).hexdigest()
        assert [sum(k == kind for k, _, _ in spans) for kind in pii.BASE_KINDS] == [r[f"n_{k}"] for k in pii.BASE_KINDS]
        assert all(any(c.isdigit() for c in texts[r["doc_id"]][int(a) : int(b)]) for _, a, b in spans)
    assert secrets > 0 and found == secrets


def test_em_orders_labelers():
    model = pii.fit_span_model({})
    assert not model.accepts(0)
    counts = Counter()
    for text in ['token = "24be64439e3e49cf46b2d7c90f3602a3d0b907ff" x'] * 50 + ["so 9807915762804490 it"] * 50:
        for *_, code in pii.scan(text)[2]:
            counts[code] += 1
    model = pii.fit_span_model(counts)
    assert (model.reliability[:, 1, 2] > model.reliability[:, 0, 2]).any() and np.allclose(model.reliability.sum(axis=2), 1)


def test_redaction_and_hard_texts(spark):
    texts = [*HARD, "mail a.b@c.de or +1 (017) 555-7713, ip 1.2.3.4"]
    out = {r["doc_id"]: r for r in pii.redact(docs_of(spark, texts)).collect()}
    assert out[len(HARD)]["text"] == "mail [EMAIL] or [PHONE], ip [IP]" and [out[i]["text"] for i in range(len(HARD))] == HARD
    assert pii.find_pii(docs_of(spark, [])).count() == 0 and pii.find_pii(docs_of(spark, texts)).count() == len(texts)


# 7 packing


def test_packing_round_trip(spark, sf, documents):
    encoder = packing.Encoder.of(packing.VOCABULARY)
    ids = {i: [*encoder.whole.encode(t, add_special_tokens=False).ids, 1] for i, t in documents.items()}
    rows = packing.pack(table(spark, sf, "documents"), part_tokens=9000, with_ids=True).collect()
    seqs, docs = defaultdict(list), defaultdict(list)
    for r in rows:
        piece = ids[r["doc_id"]][r["start"] : r["start"] + r["length"]]
        raw = np.array(piece, dtype="<u4").tobytes()
        assert r["ids_crc32"] == zlib.crc32(raw) and bytes(r["ids"]) == raw and r["doc_tokens"] == len(ids[r["doc_id"]])
        seqs[r["sequence_id"]].append((r["offset"], r["length"])), docs[r["doc_id"]].append((r["start"], r["length"]))
    gapless = lambda parts: all(a == sum(n for _, n in sorted(parts)[:i]) for i, (a, _) in enumerate(sorted(parts)))
    assert all(map(gapless, seqs.values())) and all(map(gapless, docs.values())) and set(docs) == set(ids)
    loads = [sum(n for _, n in s) for s in seqs.values()]
    assert sorted(seqs) == list(range(len(seqs))) and sum(x < 2048 for x in loads) <= 1 and max(loads) <= 2048


def test_words_encode_as_whole_texts():
    encoder = packing.Encoder.of(packing.VOCABULARY)
    r = random.Random(3)
    alphabet = "abcXYZ'’.,!-_09 éÈñßµªº¼\xa0\xad\x85\x1f\t\n$#«»İΣ́日"
    texts = ["".join(r.choice(alphabet) for _ in range(40)) for _ in range(300)] + [t or "" for t in HARD] + ["<|endoftext|>x a<|startoftext|>", "it's I'LL don't"]
    for t, got in zip(texts, encoder.encode(texts)):
        assert np.frombuffer(got, encoder.dtype).tolist() == encoder.whole.encode(t, add_special_tokens=False).ids, repr(t)


def test_curve_and_hard_texts(spark):
    cells = np.array([[a, b, c] for a in range(8) for b in range(8) for c in range(8)])
    keys = packing.hilbert_key(cells, 3)
    assert sorted(keys) == list(range(512)) and (np.abs(np.diff(cells[np.argsort(keys)], axis=0)).sum(axis=1) == 1).all()
    rows = packing.pack(docs_of(spark, HARD + ["same words again"] * 30), part_tokens=50).collect()
    assert sum(r["length"] for r in rows) == sum({r["doc_id"]: r["doc_tokens"] for r in rows}.values()) and packing.pack(docs_of(spark, [])).count() == 0


# 8 mixing


def test_mixture_meets_targets_with_built_in_functions(spark):
    sf = "/root/testdata/sf0.01"
    df = registry.queries()["op8_mixing"](spark, sf)
    assert not any(x in df._jdf.queryExecution().executedPlan().toString() for x in ("Python", "Pandas", "Arrow"))
    rows = df.collect()
    names = list(mixing.TARGETS)
    natural = {k: sum(r["tokens"] * r[f"p_{k}"] for r in rows) for k in names}
    got = {k: sum(r["rate"] * r["tokens"] * r[f"p_{k}"] for r in rows) for k in names}
    budget = min(natural[k] / mixing.TARGETS[k] for k in names)
    assert all(abs(got[k] - budget * mixing.TARGETS[k]) <= 2e-3 * natural[k] for k in names) and all(r["rate"] >= 0 for r in rows)
    assert all(abs(sum(r[f"p_{k}"] for k in names) - 1) < 1e-9 for r in rows)
    marks = {r["doc_id"]: (r["quality"], r["toxic"]) for r in table(spark, sf, "labels").collect()}
    assert np.mean([r["copies"] == 1 for r in rows if marks.get(r["doc_id"]) == (1, 0)]) > 0.97


def test_rates_against_plain_steps(spark):
    """The chained column equals projected gradient steps on arrays, and the objective falls."""
    rng = np.random.default_rng(0)
    p = rng.dirichlet([0.3, 0.3, 0.3], 200)
    t = rng.integers(1, 50, 200)
    df = spark.createDataFrame([(int(a), [float(x) for x in b]) for a, b in zip(t, p)], "tokens long, p array<double>")
    residuals, targets, natural = mixing.fit_rates(df, [0.7, 0.2, 0.1])
    rates = np.array([r[0] for r in df.select(mixing.rate_after(residuals)).collect()])
    r, losses = np.ones(200), []
    for _ in residuals:
        gap = (r * t) @ p - targets
        losses.append((gap**2 / natural).sum())
        r = np.maximum(0, r - p @ (gap / natural))
    assert np.allclose(rates, r) and (np.diff(losses) <= 1e-9).all() and losses[-1] < 0.05 * losses[0]


def test_copies_keep_the_totals_of_the_rates(spark):
    """Whole numbers of copies give each domain the tokens that the rates give it."""
    sf = "/root/testdata/sf0.1"
    rows = mixing.mix(table(spark, sf, "documents"), table(spark, sf, "labels")).collect()
    for k in mixing.TARGETS:
        natural, by_rate, by_copies = (sum(f(r) * r["tokens"] * r[f"p_{k}"] for r in rows) for f in (lambda r: 1, lambda r: r["rate"], lambda r: r["copies"]))
        assert abs(by_copies - by_rate) <= 0.01 * by_rate, (k, natural)
    assert all(abs(r["copies"] - r["rate"]) < 1 for r in rows) and all(r["copies"] == 1 for r in rows if r["p_clean"] >= mixing.WHOLE)


def test_resampling_follows_rows_and_not_ids(spark):
    """Rows that share an id, or have none, are dealt by their own texts; clashing names pass through."""
    sf = "/root/testdata/sf0.01"
    docs, labels = table(spark, sf, "documents"), table(spark, sf, "labels")
    odd = docs.withColumn("doc_id", F.when(F.col("doc_id") % 3 != 0, F.col("doc_id") % 2)).withColumn("copies", F.lit("c")).withColumn("_key", F.lit(7))
    out = mixing.resampled(odd, labels)
    want = Counter()
    rated, copies = mixing._decided(odd, labels, mixing.TARGETS, "doc_id", "text")
    for r in odd.select("*", mixing.row_key("doc_id", "text").alias("k")).join(copies.withColumnRenamed("_key", "k2").withColumnRenamed("copies", "n"), F.col("k") == F.col("k2")).collect():
        want[(r["doc_id"], r["text"])] += r["n"]
    assert out.columns == odd.columns
    assert Counter((r["doc_id"], r["text"]) for r in out.collect()) == +want


@pytest.mark.parametrize("toxic", [10, 1, 0])
def test_scarce_domains_do_not_thin_the_first(spark, toxic, caplog):
    """Clean documents stay whole at any toxic share, even where only soft posteriors are left of it."""
    kinds = [0] * (950 - toxic) + [1] * toxic + [2] * 50
    soft = [[0.994, 0.003, 0.003], [0.003, 0.994, 0.003], [0.003, 0.003, 0.994]]
    df = spark.createDataFrame([(k, 20, soft[k]) for k in kinds], "kind int, tokens long, p array<double>")
    residuals, targets, natural = mixing.fit_rates(df, list(mixing.TARGETS.values()))
    rates = {r[0]: r[1] for r in df.select("kind", mixing.rate_after(residuals).alias("r")).distinct().collect()}
    assert all(abs(v - 1) < 0.01 for v in rates.values())
    assert targets == natural and "domain 1" in caplog.text
    many = spark.createDataFrame([(k, 20, soft[k]) for k in [0] * 700 + [1] * 3 + [2] * 297], "kind int, tokens long, p array<double>")
    rates = {r[0]: r[1] for r in many.select("kind", mixing.rate_after(mixing.fit_rates(many, list(mixing.TARGETS.values()))[0]).alias("r")).distinct().collect()}
    assert abs(rates[0] - 1) < 0.01 and 0.1 < rates[2] < 0.2  # 700 x .06/.90 of 297, about .157


def test_mixing_of_hard_texts(spark):
    none = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    rows = mixing.mix(docs_of(spark, HARD), none).collect()
    assert len(rows) == len(HARD) and all(r["rate"] == 1 and r["copies"] == 1 and r["p_clean"] == 1 for r in rows)
    assert mixing.mix(docs_of(spark, []), none).count() == 0


# 10 near duplicates


def plain_components(texts):
    sets = []
    for t in texts:
        w = (t or "").encode().lower().split()
        sets.append({tuple(w)} if 0 < len(w) < 5 else set(zip(w, w[1:], w[2:], w[3:], w[4:])))
    parent = list(range(len(texts)))

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i, a in enumerate(sets):
        for j in range(i):
            b = sets[j]
            if a and b and 100 * len(a & b) >= 80 * len(a | b):
                x, y = root(i), root(j)
                parent[max(x, y)] = min(x, y)
    return [(len(s), root(i)) for i, s in enumerate(sets)]


def family(seed):
    """Near copies in chains, groups that share a passage, equal texts and short ones."""
    r = random.Random(seed)
    vocabulary = ["".join(r.choice("abcde") for _ in range(4)) for _ in range(300)]
    prose = lambda n: [r.choice(vocabulary) for _ in range(n)]
    texts, passage = list(HARD), prose(30)
    base = prose(80)
    for _ in range(25):
        base = list(base)
        for _ in range(r.choice([1, 2, 5])):
            base[r.randrange(len(base))] = r.choice(vocabulary)
        texts.append(" ".join(base))
    for _ in range(20):
        texts.append(" ".join(prose(8) + passage + prose(r.randint(2, 30))))
    texts += [t.upper() if t else t for t in texts[14:18]] + [" ".join(passage + prose(1)), " ".join(passage)]
    return texts


@pytest.mark.parametrize("seed", [1, 2])
def test_components_against_all_pairs(spark, seed):
    texts = family(seed)
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in jaccard_join.link_documents(docs_of(spark, texts).repartition(5)).collect()}
    assert [got[i] for i in range(len(texts))] == plain_components(texts)


def test_pairs_of_a_family_grow_with_its_members(spark, monkeypatch):
    """Near copies of one text, most of which do not link with one another, give few pairs to verify and the right components."""
    r = random.Random(3)
    base = [f"w{i}" for i in range(150)]
    texts = [" ".join(base)]
    for i in range(300):
        copy = list(base)
        for place in r.sample(range(150), r.choice([1, 2, 3, 4, 5])):
            copy[place] = f"e{i}x{place}"
        texts.append(" ".join(copy))
    seen, verified = [], jaccard_join.verified
    monkeypatch.setattr(jaccard_join, "verified", lambda pairs, held: seen.append(pairs.count()) or verified(pairs, held))
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in jaccard_join.link_documents(docs_of(spark, texts).repartition(5)).collect()}
    assert [got[i] for i in range(len(texts))] == plain_components(texts)
    assert 0 < sum(seen) < 4 * len(texts)


def test_forest_joins_what_all_pairs_join():
    r = np.random.default_rng(4)
    root = r.integers(0, 60, 200)
    x, y = r.integers(0, 200, (2, 900))
    apart = root[x] != root[y]
    x, y, share = x[apart], y[apart], r.random(apart.sum())
    kept = jaccard_join._forest(x, y, share, root)
    met = set(root[np.r_[x, y]].tolist())
    assert len(kept) == len(met) - 1 and {int(a) for k in kept for a in (root[x[k]], root[y[k]])} == met
    assert len(jaccard_join._forest(x[:0], y[:0], share[:0], root)) == 0


def test_filters_bound_the_overlap():
    r = random.Random(1)
    for _ in range(100):
        a = np.unique(np.array([r.getrandbits(64) for _ in range(r.randint(1, 400))], dtype=np.uint64))
        b = np.unique(np.concatenate([a[: r.randint(0, len(a))], np.array([r.getrandbits(64) for _ in range(r.randint(1, 300))], dtype=np.uint64)]))
        bound = jaccard_join.most_common(jaccard_join.class_counts(a), jaccard_join.class_counts(b), len(a), len(b))
        assert bound >= len(np.intersect1d(a, b))


def test_one_of_each_component_stays(spark):
    texts = ["one two three four five six", "ONE two three four five six", None, "", "seven"]
    docs = docs_of(spark, texts)
    assert sorted(r["doc_id"] for r in jaccard_join.keep_one_per_component(docs).collect()) == [0, 2, 3, 4]
    twice = docs.unionByName(docs.where("doc_id = 4"))
    assert sorted(r["doc_id"] for r in jaccard_join.keep_one_per_component(twice).collect()) == [0, 2, 3, 4]
    assert jaccard_join.link_documents(docs_of(spark, [])).count() == 0


def test_texts_without_or_with_shared_ids_stay(spark):
    """Only rows that another row stands for go, whatever their ids are."""
    one, two, three, four = (" ".join(f"{w}{i}" for i in range(40)) for w in "abcd")
    near = two + " more"
    rows = [(None, one), (None, two), (None, None), (None, ""), (None, three), (None, three), (7, one), (7, four), (7, near), (7, near), (8, four), (8, None), (8, " ")]
    docs = spark.createDataFrame([(i, t, "en", "s", len(t or "")) for i, t in rows], DOCS).repartition(3)
    got = sorted(((r["doc_id"], r["text"]) for r in jaccard_join.keep_one_per_component(docs).collect()), key=str)
    want = [(None, None), (None, ""), (None, three), (7, one), (7, four), (7, near), (8, None), (8, " ")]
    assert got == sorted(want, key=str)


def test_components_of_paths_and_stars(spark):
    edges = [(i, i + 1) for i in range(0, 60)] + [(100, j) for j in range(101, 130)] + [(129, 200), (5, 5)]
    got = {r["node"]: r["root"] for r in components.connected_components(spark.createDataFrame(edges, "x long, y long")).collect()}
    assert {got[i] for i in range(61)} == {0} and {got[j] for j in (100, 115, 129, 200)} == {100} and len(got) == 61 + 31


@pytest.mark.parametrize("most", [0, 40, 250_000])
def test_few_links_take_no_rounds(spark, monkeypatch, most):
    """Links that one task can join cost no rounds of jobs; by rounds, by one task or by both, components are the same."""
    r = random.Random(8)
    edges = [(r.randrange(90), r.randrange(90)) for _ in range(60)]
    tables, made = [], components.materialize
    monkeypatch.setattr(components, "ONE_TASK", most)
    monkeypatch.setattr(components, "materialize", lambda df, what: tables.append(what) or made(df, what))
    got = {x["node"]: x["root"] for x in components.connected_components(spark.createDataFrame(edges, "x long, y long").repartition(7)).collect()}
    want = {x: {x} for e in edges for x in e if e[0] != e[1]}
    for a, b in edges * 90:
        if a != b and want[a] is not want[b]:
            want[a] |= want[b]
            for x in want[b]:
                want[x] = want[a]
    assert got == {x: min(c) for x, c in want.items()}
    assert len(tables) == 2 if most == 250_000 else len(tables) >= 2


# pipeline


def test_pipeline_stages(spark, sf, documents):
    import corpus_pipeline as C

    docs = table(spark, sf, "documents")
    columns, kept = docs.columns, docs
    for name, stage in C.STAGES[:-1]:
        before = kept
        kept = C.materialize(stage(spark, before, sf), f"test-{name}")
        assert kept.columns == columns
        ids = {r["doc_id"] for r in kept.collect()}
        assert ids <= {r["doc_id"] for r in before.collect()}
        if name == "language":
            assert len(ids) >= 0.99 * len(documents)
        if name == "near_duplicates":
            order = sorted(documents)
            want = {order[root] for _, root in plain_components([documents[i] for i in order])}
            assert ids == want
        if name == "private_data":
            assert not any(pii.emails(r["text"]) for r in kept.collect())
    packed = C.STAGES[-1][1](spark, kept, sf)
    assert {r["doc_id"] for r in packed.collect()} == {r["doc_id"] for r in kept.collect()}


def test_stages_on_nulls_and_nothing(spark, sf):
    import corpus_pipeline as C

    for texts in (HARD, []):
        docs = docs_of(spark, texts)
        for name, stage in C.STAGES:
            out = stage(spark, docs, sf)
            assert out.count() >= 0
            if name != "packing":
                assert out.columns == docs.columns


def test_stages_with_clashing_names_and_repeated_rows(spark, sf):
    """Columns named like those that operators add pass through; repeated rows get the results that docstrings state."""
    import corpus_pipeline as C

    docs = table(spark, sf, "documents").limit(60)
    docs = docs.unionByName(docs.limit(10))
    names = ["score", "rejected", "bits", "lang_pred", "copies", "row", "node", "chosen", "_row", "_key", "component_id", "tokens", "rate", "p"]
    for c in names:
        docs = docs.withColumn(c, F.lit(f"own {c}"))
    docs = C.materialize(docs, "test-names")
    for name, stage in C.STAGES[:-1]:
        out = stage(spark, docs, sf)
        assert out.columns == docs.columns and out.where(" or ".join(f"{c} <> 'own {c}'" for c in names)).count() == 0, name
        assert out.count() > 0
        if name == "near_duplicates":
            assert out.count() == out.select("doc_id").distinct().count()
    assert C.STAGES[-1][1](spark, docs, sf).count() >= docs.count()


def test_fold_is_crc_modulo_three(spark):
    rows = spark.range(50).select(F.col("id").alias("doc_id"), held_out().alias("h")).collect()
    assert all(r["h"] == (zlib.crc32(str(r["doc_id"]).encode()) % 3 == 1) for r in rows)
