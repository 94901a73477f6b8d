"""Kernels of the learned operators against plain Python: Kneser-Ney probabilities, digests,
pooling and the forward pass, expectation-maximisation; recall of decontamination; and rows
without ids, repeated ids and copies in the stages that take rows away."""

import math
import random
import re
from collections import Counter, defaultdict

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from comove.llm import decontaminate, fingerprint, language_id, near_dedup, pii, quality
from comove.llm import textkernel as tk

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def frame(spark, rows):
    return spark.createDataFrame([(d, t, "en", "s", len(t or "")) for d, t in rows], SCHEMA)


# --- language identification


def kneser_ney(texts, order):
    """p(character | up to order - 1 before it), interpolated down to the uniform one."""
    counts = [Counter() for _ in range(order + 1)]
    for text in texts:
        padded = " " * (order - 1) + text
        for i in range(order - 1, len(padded)):
            counts[order][padded[i - order + 1 : i + 1]] += 1
    for k in range(order - 1, 0, -1):
        for gram in counts[k + 1]:
            counts[k][gram[1:]] += 1
    totals, kinds, discount = defaultdict(int), defaultdict(int), {}
    for k in range(1, order + 1):
        n1, n2 = sum(n == 1 for n in counts[k].values()), sum(n == 2 for n in counts[k].values())
        discount[k] = n1 / (n1 + 2 * n2) if n1 and n2 else 0.5
        for gram, n in counts[k].items():
            totals[k, gram[:-1]] += n
            kinds[k, gram[:-1]] += 1
    vocabulary = max(2, len(counts[1]))

    def p(gram):
        k = len(gram)
        lower = p(gram[1:]) if k > 1 else 1 / (vocabulary + 1)
        total = totals.get((k, gram[:-1]), 0)
        if not total:
            return lower
        d = discount[k]
        return max(counts[k][gram] - d, 0) / total * (counts[k][gram] > 0) + d * kinds[k, gram[:-1]] / total * lower

    return p


def test_language_probabilities_against_plain_kneser_ney():
    rng = random.Random(2)
    order = language_id.ORDER
    texts = ["".join(rng.choices("abcde ", weights=[5, 4, 3, 2, 1, 2], k=60)).strip() for _ in range(12)]
    texts = [re.sub(" +", " ", t) for t in texts]
    model = language_id.fit_tables({"x": _counts(texts)})
    p = kneser_ney(texts, order)
    for probe in ["abc", "aab ec", "bad cab", texts[3]]:
        padded = " " * (order - 1) + probe
        want = -sum(math.log2(p(padded[i - order + 1 : i + 1])) for i in range(order - 1, len(padded))) / len(probe)
        got, sizes, _ = language_id.entropies(model, pa.array([probe]))
        assert sizes[0] == len(probe) and got[0, 0] == pytest.approx(want, rel=1e-4)


def _counts(texts):
    grams, many = [], Counter()
    for batch in language_id._count([pa.RecordBatch.from_arrays([pa.array(["x"] * len(texts)), pa.array(texts)], names=["lang", "text"])]):
        for g, n in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
            many[g] += n
    grams = np.array(list(many), np.int64).view(np.uint64)
    return grams, np.array(list(many.values()), np.int64)


def test_training_rows_are_found_at_any_size(spark):
    rows = spark.range(40_000).select(F.col("id").alias("doc_id"), F.lit("en").alias("lang"))
    share = lambda n: language_id.chosen(rows, {"en": n}, "doc_id", "lang", 1200).count()
    assert share(100) == 40_000 and 1000 < share(40_000) < 1400
    assert share(10**10) <= 1  # a fortieth of a millionth of these rows is right
    plan = language_id.chosen(rows, {"en": 10**10}, "doc_id", "lang", 1200)._jdf.queryExecution().optimizedPlan().toString()
    assert str((1 << 62) * 1200 // 10**10) in plan  # the share itself is not rounded to nothing


def test_language_ties_and_repeats(spark):
    rows = [(i, t, lang, "s", 0) for i, (t, lang) in enumerate([("same words here", "aa"), ("same words here", "bb")] * 30)]
    rows += [(None, "same words", None, None, None), (5, "other text", "aa", "s", 1), (5, "other text", "aa", "s", 1)]
    got = language_id.identify(spark.createDataFrame(rows, SCHEMA)).collect()
    assert len(got) == len(rows) and all(r["lang_pred"] in ("aa", "bb") for r in got)
    assert len({(r["lang_pred"], r["score"]) for r in got if r["doc_id"] == 5 and r["entropy"] is not None}) <= 2


# --- fingerprints


def test_features_and_chains_against_plain_loops():
    rng = random.Random(4)
    texts = [bytes(rng.choices(range(97, 97 + k), k=n)) for k, n in ((26, 900), (5, 700), (20, 60), (26, 48), (3, 47), (26, 0))]
    data, off = np.frombuffer(b"".join(texts), np.uint8), np.concatenate([[0], np.cumsum([len(t) for t in texts])])
    rank = fingerprint.rank_levels(np.bincount(np.concatenate([fingerprint.entropy_levels(np.frombuffer(t, np.uint8)) for t in texts if len(t) >= fingerprint.WINDOW]), minlength=fingerprint.LEVELS))
    hashes, owner = fingerprint.features(data, off, rank)
    want = []
    for i, t in enumerate(texts):
        n = len(t) - fingerprint.WINDOW + 1
        if n <= 0:
            continue
        score = [int(rank[x]) for x in fingerprint.entropy_levels(np.frombuffer(t, np.uint8))]
        best = [min(range(j, min(n, j + fingerprint.FRAME)), key=lambda x: (score[x], x)) for j in range(n)]
        runs = []
        for b in best:
            if runs and runs[-1][0] == b:
                runs[-1][1] += 1
            else:
                runs.append([b, 1])
        want += [(i, t[b : b + fingerprint.WINDOW]) for b, length in runs if length >= min(fingerprint.POPULAR, max(1, n // 4)) and score[b] <= fingerprint.LEVELS]
    one = lambda b: int(tk.Sums(tk._BYTE_CODE[np.frombuffer(b, np.uint8)], tk._WORD_BASE).of(np.array([0]), np.array([len(b)]))[0])
    assert list(zip(owner.tolist(), hashes.tolist(), strict=True)) == [(i, one(b)) for i, b in want] and len(want) > 5
    for i, chain in enumerate(fingerprint.digests(data, off, rank)):
        own = hashes[owner == i].tolist() or fingerprint.short_features(np.frombuffer(texts[i], np.uint8)).tolist()
        bits = [set() for _ in range(-(-len(own) // fingerprint.FILL))]
        for place, h in enumerate(own):
            bits[place // fingerprint.FILL] |= {h >> (11 * j) & (fingerprint.BITS - 1) for j in range(fingerprint.HASHES)}
        assert [set(np.flatnonzero(np.unpackbits(f)).tolist()) for f in chain] == bits


def test_likeness_of_ties_and_parts():
    data = np.frombuffer(b"one text of words that go on and on until there is more than one window of it in the text", np.uint8)
    a = fingerprint.short_digest(data)
    b = fingerprint.short_digest(data[: len(data) // 2])
    c = fingerprint.short_digest(np.frombuffer(b"0123456789 ABCDEFGH !!!! ???? ;;;;", np.uint8))
    assert fingerprint.likeness(a, a) == 1 and fingerprint.likeness(a, b) == fingerprint.likeness(b, a) > 0.8 and fingerprint.likeness(a, c) < 0.1


# --- quality


def test_pooling_and_forward_pass_against_loops():
    rng = np.random.default_rng(1)
    table = rng.normal(size=(quality.ROWS, 2 * quality.DIM)).astype(np.float32)
    texts = ["Some words, some WORDS 12!", "", None, "ä b c", "one one one", "x" * 5000 + " y"]
    got = quality._pooled(pa.array(texts, pa.string()), table)
    for i, t in enumerate(texts):
        raw, off = tk.buffers(pa.array([t], pa.string()))
        rows, shapes, _ = quality._tokens(raw[off[0] : off[1]], off - off[0])
        every = [*rows.tolist(), *shapes.tolist()]
        if not every:
            assert not got[i].any()
            continue
        assert np.allclose(got[i, : 2 * quality.DIM], np.mean([table[r] for r in every], axis=0), atol=1e-4)
        assert got[i, 2 * quality.DIM] == pytest.approx(math.log1p(len(rows)) / 10, rel=1e-5) and got[i, 2 * quality.DIM + 1] == pytest.approx(len(set(every)) / len(every), rel=1e-5)
    net = quality.fit_network(got, np.array([1, 0, 1, 0, 1, 0.0]))
    for x, p in zip(got, quality.probability(got, net), strict=True):
        z = [(a - m) / s for a, m, s in zip(x, net["mean"], net["scale"], strict=True)]
        hidden = [max(0.0, sum(a * w for a, w in zip(z, net["w1"][:, j], strict=True)) + net["b1"][j]) for j in range(len(net["b1"]))]
        logit = sum(h * w for h, w in zip(hidden, net["w2"], strict=True)) + net["b2"][0]
        assert p == pytest.approx(1 / (1 + math.exp(-logit / net["heat"][0])), abs=1e-4)


# --- personal data


def brute_em(rows, kind, rounds):
    """Posterior of each vote pattern by the plain two-step loop over single spans."""
    spans = [v for k, v, n in rows if k == kind for _ in range(n)]
    belief = {v: min(0.95, max(0.05, 0.5 + 0.15 * sum(v))) for v in spans}
    for _ in range(rounds):
        prior = (sum(belief[v] for v in spans) + 1) / (len(spans) + 2)
        chance = []
        for i, name in enumerate(pii.LABELERS):
            known, table = pii.KNOWN.get((kind, name), {}), {}
            for truth in (1, -1):
                mass = {x: 0.5 + known.get((x, truth), 1.0 if x * truth > 0 else 0.0) for x in (-1, 0, 1)}
                for v in spans:
                    mass[v[i]] += belief[v] if truth > 0 else 1 - belief[v]
                table |= {(x, truth): mass[x] / sum(mass.values()) for x in mass}
            chance.append(table)
        fresh = {}
        for v in belief:
            yes, no = prior, 1 - prior
            for i, x in enumerate(v):
                yes, no = yes * chance[i][x, 1], no * chance[i][x, -1]
            fresh[v] = yes / (yes + no)
        belief = fresh
    return belief


def test_expectation_maximisation_against_a_plain_loop():
    rng = random.Random(3)
    rows = Counter()
    for kind in ("card", "email"):
        for _ in range(300):
            truth = rng.random() < 0.5
            rows[kind, tuple((1 if truth else -1) * (1 if rng.random() < q else -1) * (rng.random() < 0.9) for q in (0.9, 0.95, 0.7, 0.6, 0.8))] += 1
    rows = [(k, v, n) for (k, v), n in rows.items()]
    got = pii.expectation_maximisation(rows)[0]
    for kind in ("card", "email"):
        for v, p in brute_em(rows, kind, 40).items():
            assert got[kind, v] == pytest.approx(p, abs=1e-6)


def luhn(digits):
    return sum(int(c) if i % 2 == 0 else int(c) * 2 - 9 * (int(c) > 4) for i, c in enumerate(reversed(digits))) % 10 == 0


def test_labelers_reject_and_add_spans(spark):
    """Planted cards, secrets and local numbers are accepted; numbers that only pass the
    checksum, or only look like cards, are not masked."""
    rng = random.Random(9)

    def number(start, good):
        while True:
            n = start + "".join(rng.choices("0123456789", k=16 - len(start)))
            if luhn(n) == good:
                return n

    kinds, rows = [], []
    for i in range(400):
        kind = ("card", "noise", "lucky", "secret", "local", "clean")[i % 6]
        said = {"card": number(rng.choice(["4", "51", "55"]), True), "noise": number(rng.choice("0789"), False), "lucky": number(rng.choice("0789"), True) if i % 5 == 0 else number(rng.choice("0789"), False), "secret": f'api_key = "{"".join(rng.choices("0123456789abcdef", k=32))}"', "local": f"call (415) 555-{rng.randint(1000, 9999)}", "clean": "nothing here"}[kind]
        kinds.append(kind)
        rows.append((i, f"some words {said} and more words"))
    docs = frame(spark, rows)
    found = {r["doc_id"]: r for r in pii.find_personal_data(docs).collect()}
    masked = {r["doc_id"]: r["text"] for r in pii.redact(docs).collect()}
    for i, text in rows:
        if kinds[i] == "card":
            assert "<card>" in masked[i] and found[i]["n_card"] == 1
        elif kinds[i] == "secret":
            assert "<secret>" in masked[i] and "secret:" in found[i]["spans"]
        elif kinds[i] == "local":
            assert "<local_phone>" in masked[i] and "local_phone:" in found[i]["spans"]
        else:
            assert masked[i] == text
            digits = re.sub("[^0-9]", "", text)
            assert found[i]["n_card"] == int(len(digits) == 16 and luhn(digits))  # base spans stay in the listing
    assert any(luhn(re.sub("[^0-9]", "", t)) for i, t in rows if kinds[i] == "lucky")
    repeated = frame(spark, [(1, rows[0][1]), (1, rows[0][1]), (None, rows[0][1]), (2, None), (2, ""), (3, "w " * 30_000 + "a@b.example.com")])
    out = pii.redact(repeated.withColumn("found", F.lit(1)).withColumn("row", F.lit("x")))
    assert out.count() == 6 and out.columns[-2:] == ["found", "row"] and out.where("text like '%<email>%'").count() == 1
    assert pii.redact(docs.where("doc_id < 0")).count() == 0


# --- decontamination


def planted(rng, n, edits, words):
    item = rng.choices(words, k=n)
    own = list(item)
    for _ in range(edits):
        at, how = rng.randrange(len(own)), rng.choice("sdi")
        if how == "s":
            own[at] = f"x{rng.randrange(10**6)}"
        elif how == "d" and len(own) > 1:
            del own[at]
        else:
            own.insert(at, f"x{rng.randrange(10**6)}")
    return " ".join(item), " ".join([*rng.choices(words, k=40), *own, *rng.choices(words, k=40)])


@pytest.mark.parametrize("n", [3, 4, 5, 6, 8, 12, 20, 45, 90, 120, 400, 1500])
def test_recall_at_every_rate_and_length(n):
    rng = random.Random(n)
    words = [f"w{i}" for i in range(5000)]
    trials = 40 if n < 200 else 10 if n < 1000 else 4
    for rate in (0.0, 0.05, 0.1, 0.15, 0.2):
        items, texts = zip(*[planted(rng, n, int(n * rate + 1e-9), words) for _ in range(trials)], strict=True)
        made = decontaminate.prepare(list(range(trials)), list(items))
        found = {i for part in tk.slices(pa.array(texts), lower=True) for r, i, *_ in decontaminate.find_in_slice(part, made) if part.lo + r == i}
        assert len(found) >= 0.9 * trials, (n, rate, len(found))


def test_the_middle_of_five_words_may_differ():
    made = decontaminate.prepare([7], ["alpha beta gamma delta omega"])
    for text in ("so alpha beta xxx delta omega then", "alpha beta delta omega", "alpha beta gamma new delta omega"):
        got = [x for part in tk.slices(pa.array([text]), lower=True) for x in decontaminate.find_in_slice(part, made)]
        assert [(i, d) for _, i, d, *_ in got] == [(0, 1)], text
    assert not [x for part in tk.slices(pa.array(["alpha xxx gamma yyy omega"]), lower=True) for x in decontaminate.find_in_slice(part, made)]


def test_rows_that_hold_an_item_go_one_by_one(spark):
    rng = random.Random(1)
    item = " ".join(rng.choices([f"w{i}" for i in range(400)], k=25))
    clean = [" ".join(rng.choices([f"v{i}" for i in range(400)], k=60)) for _ in range(4)]
    docs = frame(spark, [(None, clean[0]), (None, f"{clean[1]} {item}"), (1, clean[2]), (1, item), (2, None), (2, ""), (3, clean[3]), (3, clean[3])])
    benchmark = spark.createDataFrame([(1, item), (2, None), (3, "")], "item_id long, text string")
    kept = decontaminate.drop_leaks(docs.withColumn("item_id", F.lit(4)), benchmark)
    assert kept.columns == [*docs.columns, "item_id"]
    assert sorted((r["doc_id"] or 0, r["text"] or "") for r in kept.collect()) == sorted([(0, clean[0]), (1, clean[2]), (2, ""), (2, ""), (3, clean[3]), (3, clean[3])])
    assert decontaminate.drop_leaks(docs, benchmark.where("item_id < 0")).count() == 8
    assert decontaminate.drop_leaks(docs.where("doc_id > 9"), benchmark).count() == 0


# --- near duplicates


def test_one_row_of_each_group_stays(spark):
    rng = random.Random(6)
    text = lambda: " ".join(rng.choices([f"w{i}" for i in range(500)], k=80))
    a, b, c, d, e = (text() for _ in range(5))
    edit = lambda t: " ".join(["new", *t.split()[1:]])
    rows = [(1, a), (2, edit(a)), (3, a), (None, b), (None, edit(b)), (5, b), (7, c), (7, d), (8, edit(c)), (9, edit(d)), (None, e), (None, edit(e)), (11, ""), (12, None), (13, " "), (14, e + " x"), (14, e + " x"), (20, "one two"), (21, "one two")]
    docs = frame(spark, rows)
    kept = sorted((r["doc_id"] or 0, r["text"] or "") for r in near_dedup.keep_first(docs.withColumn("node", F.lit(1)), percent=80).drop("node").collect())
    want = [(1, a), (5, b), (7, c), (7, d), (11, ""), (12, ""), (13, " "), (14, e + " x"), (20, "one two")]
    assert kept == sorted(want)
    groups = near_dedup.near_duplicates(docs).collect()
    assert len(groups) == len(rows)
    assert {r["component_id"] for r in groups if r["doc_id"] in (1, 2, 3)} == {1} and {r["component_id"] for r in groups if r["doc_id"] == 7} == {7}
    only = near_dedup.keep_first(frame(spark, [(None, a), (None, edit(a)), (None, d)]), percent=80)
    assert only.count() == 2 and near_dedup.keep_first(docs.where("doc_id > 99")).count() == 0
