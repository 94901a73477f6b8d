"""Operators on small tables against brute force: nulls, empty and very long texts, ties and
repeated rows, empty tables, and extra columns with clashing names."""

import hashlib
import random
import re
import zlib
from collections import Counter
from math import log10

import pytest
from pyspark.sql import functions as F

from comove.llm import decontaminate, fingerprint, hmm_lm, html_text, language_id, mixing, near_dedup, pii, quality, substring_dedup

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
ODD = [
    (900, None, None, None, None),
    (901, "", "en", "s1", 0),
    (902, " \t\n", "en", None, 3),
    (903, "word", "en", "s2", 4),
    (904, "x" * 60_000, "en", "s2", 60_000),
    (905, "ä ö   ü \U0001f600 1", "de", "s2", 9),
    (907, "a\x00b c\x01d", None, "s1", 7),
]


def words(text):
    return re.findall(r"[^\x20\x09-\x0D]+", text or "")


def lower(text):
    return re.sub("[A-Z]+", lambda m: m[0].lower(), text or "")


def corpus(n=60, seed=1):
    rng = random.Random(seed)
    vocabulary = {"en": [f"the{i}" for i in range(200)], "fr": [f"écé{i}" for i in range(200)]}
    passage = " ".join(rng.choices(vocabulary["en"], k=55))
    rows = []
    for i in range(n):
        lang = rng.choice(["en", "fr"])
        w = rng.choices(vocabulary[lang], k=rng.choice([3, 30, 120]))
        if i % 3 == 0:
            w[len(w) // 2 : len(w) // 2] = passage.split()
        rows.append((i, " ".join(w), lang, f"s{rng.choice([0, 0, 0, 1, 2])}", 0))
    for i in range(n, n + 20):  # exact and near copies
        w = rows[i % 10][1].split()
        if i % 2 and len(w) > 40:
            w[rng.randrange(len(w))] = "EDIT"
        rows.append((i, " ".join(w), rows[i % 10][2], "s1", 0))
    return rows + ODD


@pytest.fixture(scope="module")
def rows():
    return corpus()


@pytest.fixture(scope="module")
def docs(spark, rows):
    return spark.createDataFrame(rows, SCHEMA).withColumns({"row": F.lit(1), "edge": F.lit("x"), "n": F.lit(2), "words": F.lit(3), "size": F.lit(4), "key": F.lit(5), "part": F.lit(6), "label": F.lit(7)}).repartition(3)


@pytest.fixture(scope="module")
def none(docs):
    return docs.where("doc_id < 0")


def by_id(df):
    got = df.collect()
    assert len({r["doc_id"] for r in got}) == len(got)
    return {r["doc_id"]: r for r in got}


def test_substring_dedup(docs, rows, none):
    seen, truth = set(), {}
    for d, text, *_ in sorted(rows):
        w = words(text)
        gone = [False] * len(w)
        for i in range(len(w) - 19):
            k = tuple(w[i : i + 20])
            if k in seen:
                gone[i : i + 20] = [True] * 20
            seen.add(k)
        kept = " ".join(x for x, g in zip(w, gone, strict=True) if not g)
        truth[d] = (len(w), sum(gone), hashlib.sha256(kept.encode()).hexdigest(), kept)
    got = by_id(substring_dedup.dedup_substrings(docs))
    assert {d: tuple(r)[1:] for d, r in got.items()} == truth
    assert substring_dedup.dedup_substrings(none).count() == 0
    twice = substring_dedup.dedup_substrings(docs.where("doc_id in (0, 60)").union(docs.where("doc_id = 0")), texts=False)
    assert twice.where("doc_id = 0").count() == 2


def test_personal_data(spark, none):
    texts = [
        "mail a.b+c@x-y.example.com, b@c.de. c@d @e.f",
        "ip 1.2.3.4.5.6.7.8 and 256.1.1.1 and 010.0.0.255",
        "card 4465 7583 8288 9437 4465758382889437 4465-7583-8288-9438",
        "+1 (743) 555-3824 +12 +1234567890123456 ++49 30 1234567 ",
        'token = "24be64439e3e49cf46b2d7c90f3602a3d0b907ff" \U0001f600 +1 743 555 3824',
        "a@b.com_x@y.com 1-2-3-4-5-6-7-8-9-0-1-2",
        "\x01\x02a@b.co\x01 " + "9" * 5000 + " " + "a." * 4000 + " " + "1.2." * 500,
        None,
        "",
    ]
    patterns = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}

    def luhn(d):
        return sum(int(c) if i % 2 == 0 else int(c) * 2 - 9 * (int(c) > 4) for i, c in enumerate(reversed(d))) % 10 == 0

    frame = spark.createDataFrame([(i, t, "x") for i, t in enumerate(texts)], "doc_id long, text string, spans string")
    got = by_id(pii.find_personal_data(frame))
    for i, t in enumerate(texts):
        spans = []
        for place, (kind, pattern) in enumerate(patterns.items()):
            for m in re.finditer(pattern, t or ""):
                d = re.sub("[^0-9]", "", m[0])
                if {"email": lambda: True, "ip": lambda: all(int(x) <= 255 for x in m[0].split(".")), "card": lambda: 12 <= len(d) <= 19 and luhn(d), "phone": lambda: 9 <= len(d) <= 15}[kind]():
                    spans.append((m.start(), place, m.end(), kind))
        said = ",".join(f"{k}:{a}:{b}" for a, _, b, k in sorted(spans))
        counts = Counter(k for *_, k in spans)
        assert [got[i][f"n_{k}"] for k in patterns] == [counts[k] for k in patterns], t
        assert got[i]["base_sha256"] == hashlib.sha256(said.encode()).hexdigest()
        assert set(filter(None, said.split(","))) <= set(got[i]["spans"].split(","))
    masked = {r["doc_id"]: r["text"] for r in pii.redact(frame).collect()}
    assert masked[7] is None and masked[8] == "" and masked[0].startswith("mail <email>, <email>. c@d") and "<phone>" in masked[4]
    assert pii.redact(frame).columns == frame.columns
    assert pii.find_personal_data(none).count() == 0


def test_decontamination(spark, docs, rows, none):
    item = " ".join(rows[0][1].split()[:30])
    bench = spark.createDataFrame([(7, item), (8, None), (9, ""), (10, "word"), (11, "nothing like this is there at all")], "item_id long, text string")
    found = {(r["doc_id"], r["item_id"]): r["distance"] for r in decontaminate.find_leaks(docs, bench).collect()}
    exact = {(d, i) for d, t, *_ in rows for i, b in ((7, item), (10, "word")) if f" {lower(b)} " in f" {' '.join(words(lower(t)))} "}
    assert exact <= set(found) and all(found[x] == 0 for x in exact) and {i for _, i in found} <= {7, 10}
    kept = decontaminate.drop_leaks(docs, bench)
    assert kept.columns == docs.columns and {r["doc_id"] for r in kept.select("doc_id").collect()} == {d for d, *_ in rows} - {d for d, _ in found}
    assert decontaminate.find_leaks(none, bench).count() == 0 and decontaminate.find_leaks(docs, bench.where("item_id < 0")).count() == 0


def test_language(docs, rows, none):
    got = by_id(language_id.identify(docs))
    for d, text, lang, *_ in rows:
        r = got[d]
        assert r["held_out"] == (zlib.crc32(str(d).encode()) % 4 == 2) and 0 <= r["score"] <= 1
        if not any(c.isalpha() for c in text or ""):
            assert r["lang_pred"] == "und" and r["rejected"]
        elif d < 900:
            assert r["lang_pred"] == lang
    assert language_id.identify(none).count() == 0
    assert {r["lang_pred"] for r in language_id.identify(docs.withColumn("lang", F.lit(None).cast("string"))).collect()} == {"und"}


def test_hmm(docs, rows, none):
    got, counts, tokens = by_id(hmm_lm.score(docs)), Counter(), {}
    for d, text, *_ in rows:
        tokens[d] = [*words(lower(text)), None]
        if zlib.crc32(str(d).encode()) % 5 != 1:
            counts.update(tokens[d])
    total, kinds = sum(counts.values()), len(counts)
    for d, own in tokens.items():
        base = sum(log10((counts[w] + 0.5) / (total + 0.5 * (kinds + 1))) for w in own)
        r = got[d]
        assert (r["n_tokens"], r["n_known"], r["train_tokens"]) == (len(own), sum(counts[w] > 0 for w in own), total)
        assert abs(r["base_score"] - base) < 1e-6 and r["score"] < 0
    assert sum(r["score"] for r in got.values()) > sum(r["base_score"] for r in got.values())
    assert hmm_lm.score(none).count() == 0


def test_near_duplicates(docs, rows, none):
    sets = {}
    for d, text, *_ in rows:
        w = words(lower(text))
        sets[d] = {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set()
    up = {d: d for d in sets}

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for a in sets:
        for b in sets:
            both = len(sets[a] & sets[b])
            if a < b and both and 100 * both >= 85 * (len(sets[a]) + len(sets[b]) - both):
                x, y = find(a), find(b)
                up[max(x, y)] = min(x, y)
    got = by_id(near_dedup.near_duplicates(docs))
    assert {d: tuple(r)[1:] for d, r in got.items()} == {d: (len(s), find(d), find(d) == d) for d, s in sets.items()}
    kept = near_dedup.keep_first(docs)
    assert kept.columns == docs.columns and kept.count() == len({find(d) for d in sets})
    assert near_dedup.near_duplicates(none).count() == 0


def test_pipeline_takes_near_copies_from_four_fifths(spark):
    pipeline = pytest.importorskip("corpus_pipeline")
    assert near_dedup.bounds(85) == (16, 34)  # as op6 has always had them
    rng = random.Random(8)
    rows, apart = [], []
    for i in range(200):  # n words and the same with the last ones changed: Jaccard (n - 4 - cut) / (n - 4 + cut)
        n = rng.randrange(60, 140)
        cut = (n - 4) * 15 // 100 - rng.randrange(5)
        w = [f"w{rng.randrange(10**9)}" for _ in range(n)]
        rows += [(2 * i, " ".join(w)), (2 * i + 1, " ".join([*w[: n - cut], *(f"v{rng.randrange(10**9)}" for _ in range(cut))]))]
        apart.append((n - 4 - cut) / (n - 4 + cut))
    linked = {t: sum(x >= t for x in apart) for t in (0.8, 0.85)}
    assert linked[0.8] > linked[0.85] + 50 and 200 > linked[0.8] + 50
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    for kept, at in ((pipeline.near_duplicates(spark, docs, ""), 0.8), (near_dedup.keep_first(docs), 0.85)):
        assert {r["doc_id"] for r in kept.collect()} == {2 * i for i in range(200)} | {2 * i + 1 for i in range(200) if apart[i] < at}


def test_components_of_a_long_path(spark):
    links = spark.createDataFrame([(i + 1, i) for i in range(70)] + [(200, 100)], "a long, b long")
    assert {r["node"]: r["label"] for r in near_dedup.components(links).collect()} == {**{i: 0 for i in range(71)}, 100: 100, 200: 100}


def test_html(spark):
    pages = spark.createDataFrame([(1, "u", "<article>a <i>b</i><p>c</article>", 1), (2, None, None, 2), (3, "u", "", 3), (1, "u", "<article>a <i>b</i><p>c</article>", 1)], "page_id long, url string, html string, text int")
    got = sorted((r["page_id"], r["text"], r["n_chars"]) for r in html_text.extract(pages).collect())
    assert got == [(1, "a b c", 5), (1, "a b c", 5), (2, "", 0), (3, "", 0)]
    assert html_text.extract(pages.where("page_id < 0")).count() == 0


def test_mixture(docs, rows, none):
    got = by_id(mixing.plan(docs))
    sizes = {d: len(words(t)) for d, t, *_ in rows}
    per = Counter()
    for d, _, _, s, _ in rows:
        per[s] += sizes[d]
    order = sorted(per, key=lambda s: (s is None, s or ""))
    weight = {s: (5, 2, 1)[i % 3] for i, s in enumerate(order)}
    left, free, target = 1.5 * sum(sizes.values()), set(order), {}
    while True:
        share = {s: left * weight[s] / sum(weight[x] for x in free) for s in free}
        over = {s for s in free if share[s] > 2 * per[s]}
        if not over:
            target |= share
            break
        for s in over:
            target[s] = 2 * per[s]
            left -= 2 * per[s]
        free -= over
    taken = Counter()
    for d, _, _, s, _ in rows:
        r = got[d]
        assert r["size"] == sizes[d] and r["source_size"] == per[s] and abs(r["target"] - target[s]) < 1e-6
        assert 0 <= r["taken"] <= 2 * sizes[d] and r["taken"] == sum(p["words"] for p in r["pieces"])
        taken[s] += r["taken"]
    assert all(abs(taken[s] - target[s]) <= 1 for s in order)
    assert {d: r["taken"] for d, r in by_id(mixing.plan(docs.repartition(2))).items()} == {d: r["taken"] for d, r in got.items()}
    mixed = mixing.mix(docs).collect()
    assert sum(len(words(r["text"])) for r in mixed) == sum(taken.values()) and {r["shard"] for r in mixed} <= set(range(16))
    assert mixing.plan(none).count() == 0


def test_shard_quotas_are_exact(spark):
    copies = spark.createDataFrame([("a", 37), ("b", 5), (None, 11), ("c", 0)], "source string, n_copies long")
    got = {r["source"]: r["ends"] for r in mixing.shard_quotas(copies, 8).collect()}
    assert {s: e[-1] for s, e in got.items()} == {"a": 37, "b": 5, None: 11, "c": 0}
    assert all(len(e) == 8 and e == sorted(e) for e in got.values())
    per_shard = [sum(e[i] - (e[i - 1] if i else 0) for e in got.values()) for i in range(8)]
    assert max(per_shard) - min(per_shard) <= 1 and sum(per_shard) == 53


def test_fingerprints(docs, rows, none):
    got = by_id(fingerprint.compare_edited(docs))
    order = sorted(rows, key=lambda r: -r[0])
    for i, (d, text, *_) in enumerate(order):
        t, after = text or "", order[(i + 1) % len(order)][1] or ""
        edited = t[: len(t) - len(t) // 2] + after[: len(t) // 2]
        assert got[d]["n_chars"] == len(t) and got[d]["edited_sha256"] == hashlib.sha256(edited.encode()).hexdigest()
        assert 0 <= got[d]["near_edited"] <= 1 and 0 <= got[d]["near_next"] <= 1
    same = {}
    for d, text, *_ in rows:
        assert same.setdefault(text or "", got[d]["fingerprint"]) == got[d]["fingerprint"]
    ranged = by_id(fingerprint.compare_edited(docs))
    assert {d: r["edited_sha256"] for d, r in ranged.items()} == {d: r["edited_sha256"] for d, r in got.items()}
    parts = fingerprint.with_next(docs, rows_per_range=10)
    assert parts.select("part").distinct().count() > 4 and parts.where("not own").count() == parts.select("part").distinct().count()
    assert fingerprint.compare_edited(none).count() == 0


def test_fingerprints_of_texts_without_ranked_windows(spark):
    texts = ["one short text of few words", "quite another 12345", "one short text of few lines", "x", "y", "", "ab" * 3000, "z" * 3000, "ä" * 20 + "😀" * 20]
    texts += ["one short text of few words and then a longer tail that goes on past one window of bytes"]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = by_id(fingerprint.compare_edited(docs))
    prints = [got[i]["fingerprint"] for i in range(len(texts))]
    assert len(set(prints)) == len(texts) and [i for i, p in enumerate(prints) if p == "0:"] == [5]
    assert {r["doc_id"]: r["fingerprint"] for r in fingerprint.fingerprints(docs).collect()} == dict(enumerate(prints))
    assert got[1]["near_next"] < 0.2 and got[4]["near_next"] == 0 and got[6]["near_next"] == 0
    assert 0 < got[2]["near_edited"] < 1
    pair = by_id(fingerprint.compare_edited(docs.where("doc_id in (0, 9)")))
    assert pair[9]["near_next"] > 0.5 and pair[0]["near_next"] > 0.5  # one holds the other


def test_quality(spark, none):
    rng = random.Random(6)
    good = lambda: " ".join(rng.choices([f"plain{i}" for i in range(50)], k=40))
    bad = lambda: " ".join(w.upper() + "!!" for w in rng.choices([f"plain{i}" for i in range(50)], k=40))
    rows = [(i, good() if i % 4 else bad(), i % 4 and 1) for i in range(400)] + [(1000, None, 1), (1001, "", 0)]
    docs = spark.createDataFrame([(d, t, "x", 3.0) for d, t, _ in rows], "doc_id long, text string, quality string, score double")
    labels = spark.createDataFrame([(d, int(q), 0) for d, _, q in rows], "doc_id long, quality int, toxic int")
    got = by_id(quality.score(docs, labels))
    assert len(got) == len(rows)
    held = [(got[d]["predicted"], q) for d, _, q in rows if got[d]["held_out"] and d < 1000]
    assert sum(a == b for a, b in held) / len(held) > 0.97
    assert all(0 <= r["score"] <= 1 for r in got.values()) and got[1000]["score"] == got[1001]["score"]
    kept = quality.keep_good(docs, labels)
    assert kept.columns == docs.columns and 250 < kept.count() < 330
    assert quality.score(none, labels).count() == 0 and quality.score(docs, labels.where("doc_id < 0")).count() == len(rows)


def test_pipeline_stages(spark, docs, tmp_path):
    pipeline = pytest.importorskip("corpus_pipeline")
    folder = str(tmp_path)
    base = docs.select("doc_id", "text", "lang", "source", "n_chars")
    base.write.parquet(f"{folder}/documents.parquet")
    spark.createDataFrame([(i, 1, 0) for i in range(60)], "doc_id long, quality int, toxic int").write.parquet(f"{folder}/labels.parquet")
    item = docs.where("doc_id = 2").first()["text"]
    spark.createDataFrame([(1, item)], "item_id long, text string").write.parquet(f"{folder}/benchmark.parquet")
    current = spark.read.parquet(f"{folder}/documents.parquet")
    for i, (name, stage) in enumerate(pipeline.STAGES):
        out = stage(spark, current, folder)
        if i + 1 < len(pipeline.STAGES):
            assert out.columns == base.columns, name
        out.write.parquet(f"{folder}/out{i}")
        current = spark.read.parquet(f"{folder}/out{i}")
    ids = {r["doc_id"] for r in spark.read.parquet(f"{folder}/out3").collect()}
    assert 2 not in ids and 60 not in ids
    assert pipeline.run(spark, folder).count() == current.count()
