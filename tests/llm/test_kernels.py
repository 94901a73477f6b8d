"""Kernels of the training-data operators against brute force, without Spark."""

import random

import numpy as np
import pyarrow as pa
import pytest

from comove.llm import decontaminate, fingerprint, hmm_lm, html_text, language_id, near_dedup, pii, quality
from comove.llm import textkernel as tk


def _words(text):
    return [w for w in __import__("re").split(r"[\x20\x09-\x0D]+", text) if w]


def test_words_and_hashes_do_not_depend_on_neighbours():
    texts = ["a b  c", None, "", "\tx\n", "ä b c", "a b  c" * 3]
    got = list(tk.slices(pa.array(texts, pa.string())))
    assert np.concatenate([p.n_words for p in got]).tolist() == [len(_words(t or "")) for t in texts]
    alone = [next(iter(tk.slices(pa.array([t], pa.string()))), None) for t in texts]
    joined = got[0]
    for i, one in enumerate(alone):
        assert joined.hash[joined.first[i] : joined.first[i + 1]].tolist() == one.hash.tolist()


@pytest.mark.parametrize("seed", range(20))
def test_family_links_against_all_pairs(seed):
    rng = random.Random(seed)
    base = list(range(rng.randint(5, 120)))
    sets = []
    for i in range(rng.randint(2, 40)):
        s = set(base)
        for _ in range(rng.randint(0, max(1, len(base) // 10))):
            s.discard(rng.choice(base))
            s.add(1000 * (i % 7) + rng.randint(0, 30))
        sets.append(np.array(sorted(s), np.uint64))
    sets.append(np.array([5_000_000], np.uint64))
    forest = near_dedup._Sets(len(sets))
    for a, b in near_dedup.family_links(sets):
        forest.union(a, b)
    truth = near_dedup._Sets(len(sets))
    for i in range(len(sets)):
        for j in range(i):
            both = len(set(sets[i].tolist()) & set(sets[j].tolist()))
            if 100 * both >= 85 * (len(sets[i]) + len(sets[j]) - both):
                truth.union(i, j)
    assert [forest.find(i) for i in range(len(sets))] == [truth.find(i) for i in range(len(sets))]


def test_best_stretch_against_plain_table():
    rng = random.Random(3)
    for _ in range(60):
        item = np.array([rng.randint(0, 3) for _ in range(rng.randint(1, 8))], np.uint64)
        text = np.array([rng.randint(0, 3) for _ in range(rng.randint(1, 14))], np.uint64)

        def distance(a, b):
            row = list(range(len(b) + 1))
            for i, x in enumerate(a, 1):
                prev, row[0] = row[0], i
                for j, y in enumerate(b, 1):
                    prev, row[j] = row[j], min(prev + (x != y), row[j] + 1, row[j - 1] + 1)
            return row[-1]

        best = min(distance(item.tolist(), text[s:e].tolist()) for s in range(len(text) + 1) for e in range(s, len(text) + 1))
        d, s, e = decontaminate.best_stretch(item, text)
        assert d == best and distance(item.tolist(), text[s:e].tolist()) == d


def test_decontamination_recall_on_edited_items():
    rng = random.Random(5)
    vocabulary = [f"w{i}" for i in range(4000)]
    items = [" ".join(rng.choices(vocabulary, k=rng.randint(15, 60))) for _ in range(80)]
    block = decontaminate.prepare(list(range(80)), items)
    for edits, least in ((0, 1.0), (0.05, 0.98), (0.1, 0.9)):
        docs = []
        for text in items:
            w = text.split()
            for _ in range(int(len(w) * edits)):
                at = rng.randrange(len(w))
                kind = rng.random()
                w[at : at + 1] = [] if kind < 0.3 else [rng.choice(vocabulary)] if kind < 0.7 else [w[at], rng.choice(vocabulary)]
            docs.append(" ".join([*rng.choices(vocabulary, k=100), *w, *rng.choices(vocabulary, k=100)]))
        found = set()
        for part in tk.slices(pa.array(docs), lower=True):
            found |= {(part.lo + r, i) for r, i, *_ in decontaminate.find_in_slice(part, block)}
        assert len([1 for i in range(80) if (i, i) in found]) / 80 >= least
        assert all(a == b for a, b in found)


def test_hmm_recursions_against_enumeration():
    rng = np.random.default_rng(1)
    start, step, emit = rng.dirichlet([1, 1]), rng.dirichlet([1, 1], 2), rng.dirichlet([1] * 3, 2).T
    symbols, first = np.array([0, 2, 1, 1, 0]), np.array([0, 3, 5])
    from itertools import product

    total, starts, steps, emitted = 0.0, np.zeros(2), np.zeros((2, 2)), np.zeros((3, 2))
    for a, b in ((0, 3), (3, 5)):
        seq = symbols[a:b]
        weight = {s: start[s[0]] * np.prod([emit[x, z] for x, z in zip(seq, s, strict=True)]) * np.prod([step[u, v] for u, v in zip(s, s[1:], strict=False)]) for s in product((0, 1), repeat=len(seq))}
        p = sum(weight.values())
        total += np.log(p)
        for s, w in weight.items():
            starts[s[0]] += w / p
            for x, z in zip(seq, s, strict=True):
                emitted[x, z] += w / p
            for u, v in zip(s, s[1:], strict=False):
                steps[u, v] += w / p
    got = hmm_lm.expected_counts(start.astype(np.float32), step.astype(np.float32), emit.astype(np.float32), symbols, first)
    for mine, truth in zip(got, (starts, steps, emitted, total), strict=True):
        assert np.allclose(mine, truth, atol=1e-5)
    model = hmm_lm.Model(np.zeros(0, np.uint64), np.zeros(0), np.zeros(0), 1, 1, start, step, emit, 1.0)
    assert np.isclose(hmm_lm.log_likelihood(model, symbols, first).sum() * np.log(10), total)


def test_fingerprints_depend_on_the_text_alone():
    rng = random.Random(2)
    texts = ["".join(rng.choices("abcdefghij klmnop", k=rng.choice([0, 10, 60, 500, 9000]))) for _ in range(12)]
    rank = fingerprint.rank_levels(np.arange(fingerprint.LEVELS) * 7 % 501)
    whole = fingerprint.digests(*tk.buffers(pa.array(texts)), rank)
    for t, chain in zip(texts, whole, strict=True):
        assert np.array_equal(fingerprint.digests(*tk.buffers(pa.array([t])), rank)[0], chain)
    long = max(texts, key=len)
    edited = long[: len(long) // 2] + "".join(rng.choices("qrstuvwxyz", k=len(long) // 2))
    a, b = (fingerprint.digests(*tk.buffers(pa.array([t])), rank)[0] for t in (long, edited))
    other = fingerprint.digests(*tk.buffers(pa.array(["".join(rng.choices("abcdefghij klmnop", k=9000))])), rank)[0]
    assert fingerprint.likeness(a, a) == 1.0 > fingerprint.likeness(a, b) > 0.25 > fingerprint.likeness(a, other)


def test_entropy_levels_against_counts():
    data = np.frombuffer(bytes(random.Random(1).choices(range(256), k=300)), np.uint8)
    level = fingerprint.entropy_levels(data)
    for i in range(0, len(level), 17):
        counts = np.bincount(fingerprint._CLASS[data[i : i + fingerprint.WINDOW]], minlength=16)
        assert level[i] == min(fingerprint.LEVELS - 1, int(fingerprint._TERM[counts].sum()))


def test_main_text():
    page = "<html><head><title>t</title><style>x</style></head><body><header>Top</header><nav><a href=x>m</a></nav><div class='ad'>buy</div><article><h1>H &amp; 1</h1><p>One <b>bo</b>ld<br>two<p>three &nbsp; four<form>f</form><script>var t='</p>';</script><div class=comments>c</div></article><aside>side</aside><footer>f</footer></body></html>"
    assert html_text.main_text(page) == "H & 1 One bold two three four"
    assert html_text.main_text(None) == html_text.main_text("") == html_text.main_text("<nav>a</nav>") == ""
    assert html_text.main_text("plain  text") == "plain text"
    body = "<p>" + "word " * 60 + "</p>"
    page = f"<body><div><ul><li><a href=a>one</a><li><a href=b>two</a></ul></div><div id=x>{body * 3}</div></body>"
    assert html_text.main_text(page) == " ".join(["word"] * 180)
    page = "<body class='has-sidebar'><div class='page-header'>Site</div><div class='content no-sidebar'><article><div class='entry-header'><h1>T</h1></div><p>text</article></div><div class='cookie-notice'>c</div></body>"
    assert html_text.main_text(page) == "T text"
    assert html_text.main_text("<p>" * 3000 + "deep") == "deep" and html_text.main_text("<div>" * 5000 + "deep").endswith("deep")


def test_language_model_is_a_distribution_and_separates():
    english, french = "the cat sat on the mat and the dog ran " * 30, "le chat est sur la table et le chien court " * 30
    counts = {}
    for lang, text in (("en", english), ("fr", french)):
        for _, _, chars, first, _ in language_id._codes(pa.array([text])):
            key, _, _ = language_id._grams(chars, first)
            counts[lang] = np.unique(key, return_counts=True)
    model = language_id.fit_tables(counts)
    best, score, _, _ = language_id.judge(model, pa.array(["the dog and the cat", "le chien et la table", None, "123 !!", ""]))
    assert best.tolist() == [0, 1, -1, -1, -1]
    context = "th "
    letters = sorted({c for t in (english, french) for c in t})
    for j, own in enumerate((set(english), set(french))):
        total = 0.0
        for x in letters:
            key = np.array([sum(ord(c) << (16 * i) for i, c in enumerate(reversed((context + x)[-4:])))], np.uint64)
            total += 2 ** float(language_id._log_probability(model, key)[0, j]) if x in own else 0
        assert 0.9 < total < 1.01


def test_expectation_maximisation_finds_the_reliable_labelers():
    rng = random.Random(4)
    tally = {}
    for _ in range(4000):
        truth = rng.random() < 0.6
        votes = tuple((1 if truth else -1) * (1 if rng.random() < q else -1) for q in (0.95, 0.9, 0.55, 0.85, 0.8))
        tally[votes] = tally.get(votes, 0) + 1
    rows = [("email", v, n) for v, n in tally.items()]
    posterior, reliability = pii.expectation_maximisation(rows)
    right = [reliability["email", name][1, 1] for name in pii.LABELERS]
    assert right[0] > right[2] + 0.2 and right[1] > 0.8
    weights = pii.fit_classifier(rows, posterior)
    assert weights["email"][1] > weights["email"][2]


def test_network_learns_and_is_calibrated():
    rng = np.random.default_rng(0)
    x = rng.normal(size=(1500, quality.FEATURES)).astype(np.float32)
    y = (x[:, 0] + x[:, 1] > 0).astype(float)
    net = quality.fit_network(x, y)
    p = quality.probability(x, net)
    assert ((p >= 0.5) == y).mean() > 0.95 and net["heat"][0] > 0
    assert np.isfinite(quality.probability(np.zeros((1, quality.FEATURES), np.float32), quality.fit_network(np.zeros((0, quality.FEATURES)), np.zeros(0)))).all()
