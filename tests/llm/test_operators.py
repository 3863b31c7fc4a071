"""Each operator against brute force, and on the awkward rows that tables hold."""

from __future__ import annotations

import hashlib
import math
import random
import re
import time
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from skewroute.llm import arc, common, components, cotrain, iblt, jaccard, knn, maskedlm, mixing, passages, pieces, pii
from skewroute.llm.rindex import RunLengthIndex

WORD = re.compile(r"[^\x20\x09-\x0D]+")
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def prose(rng, n):
    return " ".join("".join(rng.choice("abcdefg") for _ in range(rng.randint(2, 7))) for _ in range(n))


def awkward(seed=1):
    """Nulls, empties, short, long, equal and near-equal texts, null ids, a repeated row."""
    rng = random.Random(seed)
    base = [prose(rng, 120) for _ in range(4)]
    near = base[0].split()
    near[5] = "changed"
    rows = [
        (0, None, None, None, None), (1, "", "en", "a", 0), (2, " \n\t ", "en", "a", 4), (3, "one", "en", "b", 3), (4, base[0], "en", "a", None),
        (5, base[0], "en", None, 1), (6, " ".join(near), "de", "b", 1), (7, base[1] + "\n" + base[2], "en", "c", 1), (8, "x " + base[2], "en", "a", 1),
        (9, "Ünï 😀 ▁ " + base[3], "fr", "z", 1), (10, "no" * 400, "en", "a", 1), (None, base[1], None, "q", 1), (11, base[3].upper(), "en", "b", 1), (11, base[3].upper(), "en", "b", 1),
        (12, "a b c", "en", "a", 5), (13, prose(rng, 3000), "en", "a", 5),
    ]
    return rows


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(awkward(), SCHEMA)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


def clash(df):
    """The same rows with more columns, named like those that operators make."""
    return df.withColumns({n: F.lit(1) for n in ("size", "mix", "mix_size", "target", "kept", "id", "n", "cls", "key", "spans", "h", "bucket", "copies", "taken")})


# ---------------------------------------------------------------- 1

def test_masked_scores(docs, none, spark):
    model = maskedlm.train(docs, rounds=1)
    got = {(r["doc_id"], r["n_tokens"]): r for r in maskedlm.score(clash(docs), model).collect()}
    known, p = model
    p = {k: v.astype(np.float64) for k, v in p.items()}
    for i, text, *_ in awkward():
        w = [x.lower() if x.isascii() else x for x in WORD.findall(text or "")]
        r = got[i, len(w)]
        assert (r["mean_log_likelihood"] is None) == (not w)
        if not w or len(w) > 200 or not " ".join(w).isascii():
            continue
        ids = []
        for x in w:  # one by one through the kernel
            from skewroute.llm.textkernels import words
            import pyarrow as pa

            (_, _, h), = words(pa.array([x]), True)
            ids.append(int(maskedlm.token_ids(h, known)[0]))
        total = 0.0
        for j, t in enumerate(ids):
            around = [ids[j + s] if 0 <= j + s < len(ids) else maskedlm.PAD for s in (-2, -1, 1, 2)]
            d = maskedlm.distribution(p, np.array([around]))[0]
            assert abs(d.sum() - 1) < 1e-6
            total += math.log(d[t])
        assert abs(total - r["log_likelihood"]) < 1e-3 * max(1, abs(total))
    assert maskedlm.score(none, maskedlm.train(none)).count() == 0


def test_masked_training_beats_chance(spark, small):
    d = common.table(spark, small, "documents")
    model = maskedlm.train(d)
    trained = maskedlm.score(d, model).agg(F.sum("log_likelihood")).first()[0]
    fresh = maskedlm.score(d, (model[0], maskedlm.fresh_parameters())).agg(F.sum("log_likelihood")).first()[0]
    assert trained > fresh


def test_masked_training_predicts_every_position(spark, monkeypatch):
    rng = np.random.default_rng(3)
    counts = np.array([1, 0, 7, 1, 30, 2])
    h = rng.integers(0, 2**63, counts.sum()).astype(np.uint64)
    for rounds in (1, 2, 3):
        met = np.concatenate([maskedlm.positions_of_round(h, counts, r, rounds) for r in range(rounds)])
        assert sorted(met) == list(range(len(h)))
    # Whole training: with texts of one and two words, each word is a target once.
    sizes = spark.createDataFrame([(i, f"w{i}" + f" v{i}" * (i % 2)) for i in range(40)], "doc_id long, text string")
    kept = []
    add = maskedlm.merged
    monkeypatch.setattr(maskedlm, "merged", lambda *a: kept.append(add(*a)) or kept[-1])
    maskedlm.train(sizes)
    n = sum(int(np.prod(x)) for x in maskedlm._SHAPES.values())
    assert sum(x[n] for x in kept if len(x)) == 60


def test_masked_rare_words_have_shares_of_their_class(spark):
    """Texts of unseen words, of words counted once and of rare real words, in this order of scores."""
    common_words = [f"c{i}" for i in range(maskedlm.TOKENS - maskedlm.RARE)]
    real = [f"real{i}" for i in range(400)]
    junk = [f"junk{i}" for i in range(400)]
    rows = [(i, " ".join(common_words)) for i in range(8)] + [(10 + i, " ".join(real)) for i in range(6)] + [(20, " ".join(junk))]
    train = spark.createDataFrame(rows, "doc_id long, text string")
    asked = spark.createDataFrame([(1, " ".join(real)), (2, " ".join(junk)), (3, " ".join(f"new{i}" for i in range(400))), (4, ""), (5, "c1 c2 real1 " + "new0 " * 3), (5, None)], "doc_id long, text string")
    vocab, p = model = maskedlm.train(train)
    got = {(r["doc_id"], r["n_tokens"]): r for r in maskedlm.score(asked, model).collect()}
    mean = {k: r["mean_log_likelihood"] for k, r in got.items()}
    assert mean[2, 400] < mean[1, 400] - 1 and mean[3, 400] < mean[2, 400] - 10
    assert len(got) == 6 and mean[4, 0] is None and mean[5, 0] is None and mean[5, 6] is not None
    # Against one pass over the counts; a class's words and its unseen rest make one.
    assert vocab.words.sum() == 400 * 7 and vocab.different.sum() == 800
    n = {r["h"]: r["n"] for r in vocab.counts.collect()}
    left = {h: c for h, c in n.items() if h not in set(vocab.known.view(np.int64).tolist())}
    shares = np.exp(maskedlm.log_in_class(np.array(list(left)), np.array(list(left.values())), vocab.words, vocab.different))
    rest = np.exp(maskedlm.log_in_class(np.arange(maskedlm.RARE), np.zeros(maskedlm.RARE, np.int64), vocab.words, vocab.different)) * 2.0**56
    per_class = np.bincount(np.array(list(left)) & (maskedlm.RARE - 1), weights=shares, minlength=maskedlm.RARE) + rest
    assert np.allclose(per_class, 1)
    import pyarrow as pa

    for i, text in ((1, " ".join(real)), (5, "c1 c2 real1 " + "new0 " * 3)):
        (_, counts, h), = maskedlm.words(pa.array([text]), True)
        ids = maskedlm.token_ids(h, vocab)
        total = maskedlm.log_probability(p, maskedlm.windows(ids, counts), ids).sum()
        for x, t in zip(h.view(np.int64).tolist(), ids, strict=True):
            if t >= maskedlm.TOKENS - maskedlm.RARE:
                total += maskedlm.log_in_class(np.array([x]), np.array([n.get(x, 0)]), vocab.words, vocab.different)[0]
        assert abs(total - got[i, len(ids)]["log_likelihood"]) < 1e-6 * abs(total)


def test_most_frequent_in_a_tree(spark):
    rng = random.Random(1)
    rows = [(i, rng.randrange(40)) for i in range(3000)]
    df = spark.createDataFrame(rows, "h long, n long").repartition(70)
    got = [tuple(r) for r in maskedlm.most_frequent(df, 25, 70).collect()]
    assert got == sorted(rows, key=lambda x: (-x[1], x[0]))[:25]
    assert maskedlm.most_frequent(df.limit(0), 25, 70).count() == 0


# ---------------------------------------------------------------- 2

def brute_knn(rows, k=5):
    q = {}
    for i, v in rows:
        if i is None or v is None or any(x is None or not math.isfinite(x) for x in v):
            continue
        q.setdefault(i, set()).add(tuple(math.floor(256 * x) for x in v))
    out = set()
    for i in q:
        if i % 50 == 0:
            best = {}
            for a in q[i]:
                for j in q:
                    if j != i:
                        for b in q[j]:
                            s = sum(x * y for x, y in zip(a, b))  # shorter ones count as padded with zeros
                            best[j] = max(best.get(j, s), s)
            for rank, (j, s) in enumerate(sorted(best.items(), key=lambda x: (-x[1], x[0]))[:k], 1):
                out.add((i, rank, j, s))
    return out


@pytest.mark.parametrize("hot", [0, 60])
def test_voronoi_top_k(spark, hot):
    rng = np.random.default_rng(3)
    rows = [(i, [float(x) for x in rng.normal(0, 0.3, 6)]) for i in range(220)]
    rows += [(1000 + i, [0.5, 0.25, 0.0, 0.0, 0.0, 0.1]) for i in range(hot)]
    rows += [(300, None), (350, [None, 1.0, 1.0, 1.0, 1.0, 1.0]), (351, [float("nan")] * 6), (None, [1.0] * 6), (400, []), (352, [float("inf")] * 6), (450, [0.0] * 6), rows[3]]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = knn.voronoi_top_k(df.withColumn("v", F.lit(1)), df.where("vec_id % 50 = 0"), queries_per_group=2, block_rows=40, pivots=12).collect()
    assert {tuple(r) for r in got} == brute_knn(rows)


def test_voronoi_top_k_repeated_ids_and_large_numbers(spark):
    """Ids with many different vectors take one place each; numbers past 2^53 are exact."""
    rng = np.random.default_rng(4)
    rows = [(0, [1.0, 0.0]), (8, [1.0, 0.0])] + [(7, [2.0 + i, 1.0]) for i in range(20)] + [(50, [float(x), 1.0]) for x in rng.normal(0, 1, 30)]
    rows += [(100 + i % 9, [float(x) for x in rng.normal(0, 1, 2)]) for i in range(60)]
    far = [(0, [1e7, 0.0]), (1, [1e7, 1.0]), (2, [2e7, 1.0]), (3, [2e7, 1.0 + 2.0**-8]), (4, [-3e7, 5.0]), (50, [1e7, 1.0]), (51, [2.0**40 + 1, 3.0]), (100, [0.5, 1.0])]
    for each in (rows, far):
        df = spark.createDataFrame(each, "vec_id long, embedding array<double>")
        got = knn.voronoi_top_k(df, df.where("vec_id % 50 = 0"), queries_per_group=2, block_rows=10, pivots=5).collect()
        fits = lambda s: max(-(2**63), min(2**63 - 1, s))
        assert {tuple(r) for r in got} == {(q, r, i, fits(s)) for q, r, i, s in brute_knn(each)}
    huge = spark.createDataFrame([(0, [1.5e300, 1.0]), (1, [-1.0e300, 0.0]), (2, [1e308, 1e308]), (3, [0.0, 2.0])], "vec_id long, embedding array<double>")
    assert [tuple(r)[2:] for r in knn.voronoi_top_k(huge, huge.where("vec_id = 0")).orderBy("rank").collect()] == [(2, 2**63 - 1), (3, 2 * 256 * 256), (1, -(2**63))]


def test_voronoi_top_k_small_and_empty(spark):
    df = spark.createDataFrame([(0, [1.0, 2.0]), (7, [1.0, 1.0])], "vec_id long, embedding array<float>")
    assert [tuple(r) for r in knn.voronoi_top_k(df, df.where("vec_id = 0")).collect()] == [(0, 1, 7, 256 * 256 * 3)]
    assert knn.voronoi_top_k(df.limit(0), df.limit(0)).count() == 0
    one = df.where("vec_id = 0")
    assert knn.voronoi_top_k(one, one).count() == 0


# ---------------------------------------------------------------- 3

def test_mix(docs, none):
    rows = {(r["doc_id"], r["size"]): r for r in mixing.mix_table(clash(docs)).collect()}
    sizes, total = defaultdict(int), 0
    for i, text, _, source, _ in awkward():
        n = len(WORD.findall(text or ""))
        assert (i, n) in rows
        sizes[source] += n
        total += n
    names = sorted(x for x in sizes if x is not None) + [None]
    weight = {x: (3, 1, 2)[i % 3] for i, x in enumerate(names)}
    target, free, left = {}, set(names), 1.5 * total
    while True:  # the excess goes to the others by weight
        w = sum(weight[x] for x in free)
        over = {x for x in free if left * weight[x] / w > 2 * sizes[x]}
        if not over:
            target |= {x: left * weight[x] / w for x in free}
            break
        for x in over:
            target[x] = 2.0 * sizes[x]
            left -= target[x]
        free -= over
        if not free:
            break
    for i, text, _, source, _ in awkward():
        r = rows[i, len(WORD.findall(text or ""))]
        if sum(1 for x in awkward() if x[0] == i) == 1:
            assert r["source_size"] == sizes[source] and abs(r["target"] - target[source]) < 1e-6
        assert r["taken"] <= 2 * r["size"]
    again = {(r["doc_id"], r["size"]): r for r in mixing.mix_table(docs).collect()}
    assert again == rows
    assert mixing.mix_table(none).count() == 0
    assert mixing.emit(docs).columns == docs.columns
    assert mixing.emit(docs).count() == sum(r["copies"] for r in mixing.mix_table(docs).collect())


# ---------------------------------------------------------------- 4

EMAIL = re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
IP = re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")
CARD = re.compile(r"[0-9]([\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")


def plain(t):
    digits = lambda s: re.sub("[^0-9]", "", s)

    def luhn(d):
        s = [int(c) * (2 if i % 2 else 1) for i, c in enumerate(reversed(d))]
        return sum(x - 9 if x > 9 else x for x in s) % 10 == 0

    return {
        "email": [m.span() for m in EMAIL.finditer(t)],
        "ip": [m.span() for m in IP.finditer(t) if all(int(x) <= 255 for x in m[0].split("."))],
        "card": [m.span() for m in CARD.finditer(t) if 13 <= len(digits(m[0])) <= 19 and luhn(digits(m[0]))],
        "phone": [m.span() for m in PHONE.finditer(t) if 9 <= len(digits(m[0])) <= 15],
    }


def test_plain_identifiers_match_the_patterns():
    rng = random.Random(4)
    for _ in range(4000):
        t = "".join(rng.choice("ab1234567890 ..--@@++()é") for _ in range(rng.randint(0, 60)))
        assert pii.plain_spans(t) == plain(t)


@pytest.mark.parametrize(
    ("text", "found"),
    [
        ("mail john.doe [at] example [dot] com now", [("email", "john.doe [at] example [dot] com")]),
        ("john dot smith at example dot co dot uk", [("email", "john dot smith at example dot co dot uk")]),
        ("plus four four two zero seven nine four six zero nine five eight ok", [("phone", "plus four four two zero seven nine four six zero nine five eight")]),
        ("ip one nine two dot one six eight dot zero dot one", [("ip", "one nine two dot one six eight dot zero dot one")]),
        ("uѕer​@exаmple.com", [("email", "uѕer​@exаmple.com")]),
        ("+１ (555) 123-4567", [("phone", "+１ (555) 123-4567")]),
        ("call +one five five five zero one double two three four now", [("phone", "+one five five five zero one double two three four")]),
        ("call + one five five five zero one two three four now", [("phone", "+ one five five five zero one two three four")]),
        ("write to jane.19 at mail5.example.com today", [("email", "jane.19 at mail5.example.com")]),
        ("jane.19&#64;mail5&#46;example&#46;com", [("email", "jane.19&#64;mail5&#46;example&#46;com")]),
        ("jane.19 @ mail5 . example . com", [("email", "jane.19 @ mail5 . example . com")]),
        ("we met at example.com and left. At last. The end", []),
        ("192[.]168(.)1 [dot] 1", [("ip", "192[.]168(.)1 [dot] 1")]),
        ("we arrive at this point in time, at the dot", []),
        ("a@b.c", [("email", "a@b.c")]),
        ("juan arroba correo punto es", [("email", "juan arroba correo punto es")]),
        ("write to anna at mail dot ca, please", [("email", "anna at mail dot ca")]),
        ("lee arobase courrier point be", [("email", "lee arobase courrier point be")]),
        ("tel:five-five-five-one-two-three-four-five-six", []),
        ("(plus-four-nine-five-five-one-two-three-four-five-six)", [("phone", "plus-four-nine-five-five-one-two-three-four-five-six")]),
        ("\t+one,two,three,four,five,six,seven,eight,nine.", [("phone", "+one,two,three,four,five,six,seven,eight,nine")]),
        ("+4 one 55 five 01 two 345 six 79", [("phone", "+4 one 55 five 01 two 345 six 79")]),
        ("card four 111 1111 1111 111 one", [("card", "four 111 1111 1111 111 one")]),
        ("host 10 dot one dot 0 dot 7 is up", [("ip", "10 dot one dot 0 dot 7")]),
        ("chapter one 5 and 12 two of four", []),
        ("maria at example.com", []),  # cannot be told from "met at example.com"
    ],
)
def test_disguises(text, found):
    _, every = pii.all_spans(text)
    assert [(k, text[s:e]) for k in pii.KINDS for s, e in every[k]] == found


def disguised(rng):
    """A random identifier behind a random disguise, and its kind."""
    word = lambda: "".join(rng.choice("bcdfgklmnprst") + rng.choice("aeou") for _ in range(rng.randint(2, 4)))
    names = ["zero", "one", "two", "three", "four", "five", "six", "seven", "eight", "nine"]
    alike = str.maketrans("aeopcx", "аеорсх")
    kind = rng.choice(["email", "ip", "phone"])
    if kind == "email":
        at, dot = rng.choice([(" [at] ", " [dot] "), ("(at)", "(dot)"), (" at ", " dot "), (" arroba ", " punto "), ("&#64;", "&#46;"), (" @ ", " . "), ("{at}", ".")])
        t = f"{word()}.{word()}{at}{word()}{dot}{rng.choice(['com', 'org', 'net', 'es', 'de', 'ca', 'us'])}"
        return kind, t if rng.random() < 0.7 else f"{word()}.{word()}@{word()}.com".translate(alike)
    if kind == "ip":
        dot = rng.choice(["[.]", " dot ", "(dot)", " [dot] "])
        return kind, dot.join(str(rng.randint(0, 255)) for _ in range(4))
    digits = [rng.randint(1, 9) for _ in range(rng.randint(9, 13))]
    return kind, rng.choice(["+", "plus "]) + rng.choice([" ", "-", ", "]).join(names[d] for d in digits)


def test_planted_disguises_in_whole_texts(spark, small):
    """Disguised identifiers in the given texts are found with their spans; the texts alone have none."""
    rng = random.Random(12)
    caught = planted = false = clean = 0
    for (text,) in spark.read.parquet(small + "/documents.parquet").select("text").collect():
        base, every = pii.all_spans(text)
        before = sum(map(len, every.values()))
        clean += 1
        false += before > sum(map(len, base.values()))
        kind, d = disguised(rng)
        at = rng.choice([m.end() for m in re.finditer(r"[^\d\W]+[.,]?\n|^|[.,]?$", text)])
        lead = text[:at] + ("\n" if at else "") + "see "
        found = pii.all_spans(lead + d + " now\n" + text[at:])[1][kind]
        planted += 1
        caught += (len(lead), len(lead) + len(d)) in found
    assert caught >= 0.97 * planted and false <= 0.03 * clean


@pytest.mark.parametrize("unit", ["ab dot ", "a at b ", " ", "[ ", "one ", "a.", "@ ", "1 dot ", "at dot ", "a[dot]", "one-1-", "\u0430"])
def test_disguises_in_linear_time(unit):
    took = []
    for n in (20_000, 160_000):
        text = unit * (n // len(unit)) + "x [at] y [dot] com one two +"
        best = math.inf
        for _ in range(2):
            t = time.process_time()
            pii.all_spans(text)
            best = min(best, time.process_time() - t)
        took.append(best)
    assert took[1] < 2 and took[1] < 24 * took[0] + 0.1


def test_personal_data_rows(docs, none, spark):
    rows = pii.find_personal_data(clash(docs)).collect()
    assert len(rows) == docs.count() and all(r["base_sha256"] == hashlib.sha256(b"").hexdigest() for r in rows)
    assert pii.find_personal_data(none).count() == 0
    df = spark.createDataFrame([(1, "x@y.org and 4111 1111 1111 1111"), (2, None)], "doc_id long, text string")
    assert [r["text"] for r in pii.redact_documents(df).orderBy("doc_id").collect()] == ["[EMAIL] and [CARD]", None]


# ---------------------------------------------------------------- 5

def brute_components(rows, n, percent):
    lower = {i: i + 32 for i in range(65, 91)}
    sets = []
    for i, t, *_ in rows:
        w = WORD.findall((t or "").translate(lower))
        sets.append((i, {tuple(w[k : k + n]) for k in range(len(w) - n + 1)} if len(w) >= n else {tuple(w)} if w else set()))
    at = list(range(len(sets)))

    def find(x):
        while at[x] != x:
            x = at[x]
        return x

    links = [0] * len(sets)
    for a in range(len(sets)):
        for b in range(a):
            x, y = sets[a][1], sets[b][1]
            if x and y and 100 * len(x & y) >= percent * len(x | y):
                at[find(a)] = find(b)
                links[a] += 1
                links[b] += 1
    least = defaultdict(list)
    for j, (i, _) in enumerate(sets):
        least[find(j)].append(i)
    return Counter((i, len(s), min((x for x in least[find(j)] if x is not None), default=None), links[j]) for j, (i, s) in enumerate(sets))


JOINED = ("doc_id", "n_shingles", "component_id", "n_links")


def test_jaccard_classes(docs, none):
    got = Counter(tuple(r) for r in jaccard.jaccard_classes(clash(docs), words=4, percent=85).select(*JOINED).collect())
    assert got == brute_components(awkward(), 4, 85)
    assert jaccard.jaccard_classes(none).count() == 0


@pytest.mark.parametrize(("seed", "split"), [(1, 1024), (2, 1024), (3, 7)])
def test_jaccard_chains_and_clouds(spark, monkeypatch, seed, split):
    monkeypatch.setattr(jaccard, "SPLIT", split)
    monkeypatch.setattr(jaccard, "SQUARE_SHINGLES", 60 * split)
    rng = random.Random(seed)
    base = prose(rng, 90).split()
    rows = []
    for i in range(60):  # near copies, some of which only link through others
        w = list(base)
        for _ in range(rng.randint(0, 5)):
            w[rng.randrange(len(w))] = "new" + str(rng.randrange(50))
        rows.append((i, " ".join(w)))
    rows += [(100 + i, prose(rng, 60)) for i in range(20)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = Counter(tuple(r) for r in jaccard.jaccard_classes(df, words=4, percent=85).select(*JOINED).collect())
    assert got == brute_components(rows, 4, 85)


@pytest.mark.parametrize("percent", [50, 80, 85, 100])
def test_useful_members_of_a_list(monkeypatch, percent):
    """The sweep over sizes against all pairs; a million members in bounded time."""
    rng = np.random.default_rng(percent)
    for few in range(300):
        monkeypatch.setattr(jaccard, "FEW", 64 * (few % 2))
        m = rng.integers(1, 30)
        n = rng.integers(1, rng.integers(2, 60), m)
        pos = (rng.random(m) * jaccard.prefix_length(n, percent)).astype(np.int64)
        want = [
            any(i != j and min(n[i] - pos[i], n[j] - pos[j]) >= jaccard.least_overlap(n[i], n[j], percent) and 100 * min(n[i], n[j]) >= percent * max(n[i], n[j]) for j in range(m))
            for i in range(m)
        ]
        assert jaccard.useful(n, pos, percent).tolist() == want
    n = rng.integers(100, 3000, 1_000_000)
    t = time.process_time()
    jaccard.useful(n, (rng.random(len(n)) * jaccard.prefix_length(n, percent)).astype(np.int64), percent)
    assert time.process_time() - t < 10


def test_classes_are_told_apart_by_128_bits(spark, monkeypatch):
    """With a digest of two bits most sets share their name, and nothing changes."""
    whole = jaccard.digests

    def weak(sizes, sets, salt=0xD6E8FEB86659FD93):
        d = whole(sizes, sets, salt)
        return np.where(sizes > 0, d % np.uint64(4) + np.uint64(1), np.uint64(0)) if salt == 0xD6E8FEB86659FD93 else d

    monkeypatch.setattr(jaccard, "digests", weak)
    rng = random.Random(6)
    base = [prose(rng, 60) for _ in range(12)]
    rows = [(i, t) for i, t in enumerate(base + base[:4] + [t + " more" for t in base[:6]])]
    got = Counter(tuple(r) for r in jaccard.jaccard_classes(spark.createDataFrame(rows, "doc_id long, text string"), words=4, percent=85).select(*JOINED).collect())
    assert got == brute_components(rows, 4, 85)


def test_keep_one_of_rows_without_ids(spark):
    rng = random.Random(8)
    texts = [prose(rng, 30) for _ in range(3)]
    rows = [(None, texts[0]), (None, texts[1]), (None, texts[1]), (3, texts[2]), (3, texts[0] + " x"), (None, texts[2]), (None, ""), (None, None), (4, " ")]
    got = Counter(tuple(r) for r in jaccard.keep_one(spark.createDataFrame(rows, "doc_id long, text string"), words=5, percent=80).collect())
    assert got == Counter([(None, texts[1]), (3, texts[2]), (3, texts[0] + " x"), (None, ""), (None, None), (4, " ")])
    assert jaccard.keep_one(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def test_keep_one(docs):
    kept = jaccard.keep_one(clash(docs), words=5, percent=80)
    ids = Counter(r["doc_id"] for r in kept.collect())
    assert max(n for i, n in ids.items() if i is not None) == 1 and 5 not in ids and 6 not in ids and 4 in ids and 0 in ids
    assert kept.columns == clash(docs).columns


def test_jaccard_sets_of_passing_pairs_alone(spark, monkeypatch):
    """Classes that only share a list send signatures; whole sets go out for those of a pair that passes them."""
    rng = random.Random(4)
    line, near = prose(rng, 400).split(), prose(rng, 100).split()
    rows = [(i, " ".join(line[i : i + 5])) for i in range(300)] + [(1000, " ".join(near)), (1001, " ".join([*near, "more"]))]
    made, whole = Counter(), jaccard.materialize

    def counted(df, name):
        out = whole(df, name)
        made[name] += out.count()
        return out

    monkeypatch.setattr(jaccard, "materialize", counted)
    got = Counter(tuple(r) for r in jaccard.jaccard_classes(spark.createDataFrame(rows, "doc_id long, text string"), words=4, percent=85).select(*JOINED).collect())
    assert got == brute_components(rows, 4, 85)
    assert made["jaccard-lists"] > 100 and 2 <= made["jaccard-sets"] < 10  # some signatures of 64 bits agree by chance


def test_jaccard_sets_that_only_squares_ask_for(spark, monkeypatch):
    """Classes of one long list whose partners are in other parts of it get their sets in a later scan."""
    monkeypatch.setattr(jaccard, "SPLIT", 2)
    rng, rows, made, whole = random.Random(8), [], Counter(), jaccard.materialize
    shared = prose(rng, 8)  # all texts share its shingles, which are rarer than the rest but for three
    for g in range(10):
        base = " ".join([prose(rng, 40)] * 30)
        rows += [(2 * g, f"{base} {shared}"), (2 * g + 1, f"{shared} {base}")]
    monkeypatch.setattr(jaccard, "materialize", lambda df, name: made.update([name]) or whole(df, name))
    got = Counter(tuple(r) for r in jaccard.jaccard_classes(spark.createDataFrame(rows, "doc_id long, text string"), words=4, percent=85).select(*JOINED).collect())
    assert got == brute_components(rows, 4, 85)
    assert {r[3] for r in got} == {1} and made["jaccard-sets"] == 2


def test_jaccard_links_of_components_with_empty_parts(spark, monkeypatch):
    """A square of two parts one of which is empty counts nothing again."""
    monkeypatch.setattr(jaccard, "SPLIT", 2)
    rng, rows = random.Random(8), []
    for g in range(12):
        base = prose(rng, 40).split()
        rows += [(10 * g + i, " ".join([*base, *(f"{c}{g}" for c in "vwxyz"[:i])])) for i in range(5)]
    got = Counter(tuple(r) for r in jaccard.jaccard_classes(spark.createDataFrame(rows, "doc_id long, text string"), words=4, percent=85).select(*JOINED).collect())
    assert got == brute_components(rows, 4, 85)


def test_components(spark):
    rng = random.Random(9)
    edges = [(rng.randrange(300), rng.randrange(300)) for _ in range(180)] + [(1000 + i, 1001 + i) for i in range(40)]
    at = {}

    def find(x):
        at.setdefault(x, x)
        while at[x] != x:
            x = at[x]
        return x

    for u, v in edges:
        a, b = find(u), find(v)
        at[max(a, b)] = min(a, b)
    got = {r["node"]: r["root"] for r in components.components(spark.createDataFrame(edges, "u long, v long")).collect()}
    assert got == {x: find(x) for u, v in edges if u != v for x in (u, v)}
    assert components.components(spark.createDataFrame([], "u long, v long")).count() == 0


@pytest.mark.parametrize("local", [40, 1000])
def test_components_solved_by_tasks(spark, monkeypatch, local):
    """Edges that one task holds need no rounds; more are solved in parts, then by rounds."""
    edges = [(5 * i + k, 5 * i + 5 + k) for i in range(60) for k in (0, 1)] + [(7, 7)]
    made, whole = [], components.materialize
    monkeypatch.setattr(components, "materialize", lambda df, name: made.append(name) or whole(df, name))
    monkeypatch.setattr(components, "LOCAL", local, raising=False)
    got = {r["node"]: r["root"] for r in components.components(spark.createDataFrame(edges, "u long, v long")).collect()}
    assert got == {5 * i + k: k for i in range(61) for k in (0, 1)}
    assert (len(made) == 1) == (local == 1000)


# ---------------------------------------------------------------- 6

def test_pieces_round_trip_and_scan():
    p, rng = pieces.pieces(pieces.default_model()), random.Random(5)
    for _ in range(120):
        al = rng.choice(["ab c", "the on  ", "xé▁ \n😀", "   a", "qqqq"])
        text = "".join(rng.choice(al + "thein g") for _ in range(rng.randint(1, 300)))
        whole = p.encode(text)
        direct = np.frombuffer(p.best(" " + text, 0, len(text) + 1)[0], np.int32)
        assert whole.tolist() == direct.tolist() and p.decode(whole.tolist()) == text
        for chunk in (16, 17, 40, 100):  # ties, too, fall as in the whole text
            assert pieces.encode_in_chunks(text, p, chunk).tolist() == whole.tolist()


def test_max_plus_products_associate():
    rng = np.random.default_rng(1)
    m = rng.integers(-100, 0, (9, 4, 4))
    want = m[0]
    for i in range(1, 9):
        want = (want[:, :, None] + m[i][None]).max(1)
    assert (pieces.prefixes(m)[-1] == want).all()


def test_encode_documents(docs, none):
    rows = pieces.encode_documents(clash(docs), chunk=700).collect()  # several texts come in chunks
    p = pieces.pieces(pieces.default_model())
    assert len(rows) == len(awkward()) and all(r["round_trip"] for r in rows)
    texts = Counter((i, t or "") for i, t, *_ in awkward())
    assert Counter((r["doc_id"], p.decode(r["ids"])) for r in rows) == texts
    assert all(r["ids"] == p.encode(p.decode(r["ids"])).tolist() for r in rows)  # whatever the chunks
    assert pieces.encode_documents(none).count() == 0
    back = pieces.decode_documents(pieces.encode_documents(docs)).collect()
    assert Counter((r["doc_id"], r["text"]) for r in back) == texts


# ---------------------------------------------------------------- 7

def test_co_training_learns(spark, small):
    d, labels = common.table(spark, "/root/testdata/sf0.01", "documents"), common.table(spark, "/root/testdata/sf0.01", "labels")
    train, test = labels.where("doc_id % 3 <> 0"), labels.where("doc_id % 3 = 0")
    model = cotrain.fit_model(d, train)
    got = cotrain.score_documents(d, model).join(test, "doc_id")
    right = got.agg(F.avg((F.col("keep") == (F.col("quality") == 1)).cast("int"))).first()[0]
    assert right > 0.97
    assert any(r["to_page"] + r["to_text"] for r in model.rounds)


def test_co_training_uses_all_documents(spark):
    """Pseudo-labels grow with the documents and reach a source of three rows."""
    rng = random.Random(5)
    rows = []
    for i in range(9000):
        words = rng.choices("the of and tree house river lamp stone".split() if i % 2 else "$$$ !!! 000 ### @@@ %%%".split(), k=30)
        source = "tiny" if i in (5001, 5003, 5005) else f"s{i % 2}{i // 2 % 3}"
        rows.append((i, " ".join(words), ("en", "de")[i // 4 % 2], source, 1))
    d = spark.createDataFrame(rows, SCHEMA).repartition(4)
    labels = spark.createDataFrame([(i, i % 2, 0) for i in range(300)], "doc_id long, quality int, toxic int")
    model = cotrain.fit_model(d, labels)
    taken = [min(r["to_text"], r["to_page"]) for r in model.rounds]
    assert taken == sorted(taken) and taken[-1] > 8000
    assert set(model.rounds[-1]["cells"]) == {len({(r[2], r[3]) for r in rows[300:]})}
    right = cotrain.score_documents(d, model).where("keep = (doc_id % 2 = 1)").count()
    assert right > 8900


def test_quotas_take_the_surest_first():
    counts = np.zeros((2, cotrain.CELLS, cotrain.BINS), np.int64)
    counts[1, 7, [3, 30, 31]] = 40, 10, 5
    got = cotrain.shares_taken(counts, 0.4)[1, 7]  # 22 of 55
    assert got[31] == 1 and got[30] == 1 and abs(got[3] - 7 / 40) < 1e-6
    assert (cotrain.shares_taken(counts, 1.0)[counts > 0] == 1).all()


def test_co_training_awkward(docs, none, spark):
    labels = spark.createDataFrame([(4, 1, 0), (10, 0, 0), (7, 1, None), (3, 0, 0), (8, 1, 0), (None, 1, 0), (9, None, 0), (4, 1, 0)], "doc_id long, quality int, toxic int")
    model = cotrain.fit_model(docs, labels)
    assert cotrain.score_documents(clash(docs), model).count() == docs.count()
    assert cotrain.keep_good(clash(docs), model).columns == clash(docs).columns
    assert cotrain.fit_model(docs, labels.limit(0)) is None
    assert {r["quality_score"] for r in cotrain.score_documents(docs, None).collect()} == {0.5}
    assert cotrain.score_documents(none, model).count() == 0
    assert cotrain.fit_model(none, labels) is None


# ---------------------------------------------------------------- 8

def brute_removed(rows, length):
    seen, out = set(), Counter()
    keyed = sorted({(i is None, i if i is not None else 0, t or "") for i, t, *_ in rows}, key=lambda x: (x[0], x[1]))
    done = {}
    for null, i, t in keyed:
        b = t.encode()
        cut = bytearray(len(b))
        for j in range(len(b) - length + 1):
            w = b[j : j + length]
            if w in seen:
                cut[j : j + length] = b"\1" * length
            seen.add(w)
        runs = sum(1 for k in range(len(cut)) if cut[k] and (k == 0 or not cut[k - 1]))
        done[null, i, t] = (len(b), sum(cut), runs, hashlib.sha256(bytes(x for x, y in zip(b, cut) if not y)).hexdigest())
    for i, t, *_ in rows:
        out[(i, *done[i is None, i if i is not None else 0, t or ""])] += 1
    return out


@pytest.mark.parametrize(("hot", "chunk"), [(passages.HOT, passages.CHUNK), (2, 3000)])
def test_repeated_passages(docs, none, hot, chunk):
    got = Counter(tuple(r) for r in passages.remove_repeats(clash(docs), hot=hot, chunk=chunk).collect())
    assert got == brute_removed(awkward(), 100)
    assert passages.remove_repeats(none).count() == 0


def test_long_text_in_segments(spark, monkeypatch):
    monkeypatch.setattr(passages, "BLOCK", 2000)
    rng = random.Random(2)
    a = prose(rng, 900)
    rows = [(1, a), (2, prose(rng, 50) + a[1000:5000] + prose(rng, 30)), (3, a[:300] * 30)]
    data = __import__("pyarrow").array([t for _, t in rows])
    from skewroute.llm.textkernels import buffers

    buf, at = buffers(data)
    windows = Counter()
    for first, part, skipped in passages._segments(buf, at, 100):
        text, start, count, *_ = passages._extents(buf, part, 100)
        for t, s, c in zip(text, start - (part - part[0])[text] + skipped, count):
            for w in range(s, s + c):
                windows[first + t, w] += 1
    assert windows == Counter({(i, j): 1 for i, (_, t) in enumerate(rows) for j in range(len(t) - 99)})


def test_run_length_index():
    rng = random.Random(3)
    for _ in range(150):
        base = bytes(rng.choice(b"ab\x00\xff") for _ in range(rng.randint(1, 30)))
        strings = []
        for _ in range(rng.randint(1, 6)):
            s = bytearray(base[rng.randint(0, len(base) - 1) :])
            if s and rng.random() < 0.5:
                s[rng.randrange(len(s))] = rng.choice(b"abc")
            strings.append(bytes(s))
        ix = RunLengthIndex(np.frombuffer(b"".join(strings), np.uint8), [len(s) for s in strings])
        for _ in range(5):
            s = rng.choice(strings)
            i = rng.randrange(len(s))
            p = s[i : i + rng.randint(1, 12)]
            want = [(k, o) for k, x in enumerate(strings) for o in range(len(x) - len(p) + 1) if x[o : o + len(p)] == p]
            assert ix.count(p) == len(want) and ix.locate(p) == want
        patterns = [bytes(rng.choice(base + b"z") for _ in range(rng.randint(0, 9))) + rng.choice(strings) for _ in range(4)]
        length, place = ix.matching_statistics(np.frombuffer(b"".join(patterns), np.uint8), [len(x) for x in patterns])
        j = 0
        for p in patterns:
            for i in range(len(p)):
                want = max((n for n in range(len(p) - i + 1) if any(p[i : i + n] in x for x in strings)), default=0)
                assert length[j] == want and (place[j] == -1) == (want == 0)
                if want:
                    k, o = ix.place(int(place[j]))
                    assert strings[k][o : o + want] == p[i : i + want]
                j += 1
    runs = RunLengthIndex(np.frombuffer(b"abcabcabc" * 50, np.uint8), [450]).runs
    assert runs < 20  # repetitive text, few runs


@pytest.mark.parametrize("kinds", [2, 3, 5, 8, 33])
def test_windows_of_earlier_strings(kinds):
    rng = random.Random(kinds)
    length = 12
    strings, group = [], []
    for g in range(6):
        # As extents of one anchor: a marker within, and no window twice in one string.
        sides = [bytes(rng.choice(b"ab") for _ in range(length - 4)) for _ in range(3)]
        for _ in range(rng.randint(1, kinds)):
            strings.append(rng.choice(sides)[rng.randint(0, 4) :] + b"#%03d" % g + rng.choice(sides)[: rng.randint(4, length - 4)])
            group.append(g)
    got = passages.earlier_matches(np.frombuffer(b"".join(strings), np.uint8), np.array([len(x) for x in strings]), np.array(group), length)
    j, seen = 0, set()
    for x in strings:
        own = [x[i : i + length] for i in range(len(x))]
        assert got[j : j + len(x)].tolist() == [len(w) == length and w in seen for w in own]
        seen |= {w for w in own if len(w) == length}
        j += len(x)


def test_a_passage_that_very_many_share(spark):
    """One passage in a third of 30,000 short texts, with different surroundings."""
    rng = random.Random(3)
    passage = prose(rng, 40)
    rows = [(i, f"{prose(rng, 3)} {passage} {i}" if i % 3 else prose(rng, 20)) for i in range(30_000)]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(16)
    got = {tuple(r) for r in passages.remove_repeats(df).collect()}
    assert got == set(brute_removed(rows, 100))


# ---------------------------------------------------------------- 9

def test_archives_are_rolled_by_bytes(spark, monkeypatch):
    """Large pages that lie together do not make a large archive; one page may exceed a part."""
    monkeypatch.setattr(arc, "PART_BYTES", 50_000)
    monkeypatch.setattr(arc, "PARTS", 2)
    rng = random.Random(1)
    page = lambda n: "".join(rng.choice("abcdefgh <>\n") for _ in range(n))
    rows = [(i, f"http://h/{i}", page(50)) for i in range(300)] + [(1000 + i, "http://l/", page(20_000)) for i in range(40)] + [(2000, "u", page(3_000_000)), (2001, "u", ""), (2002, "u", None)]
    df = spark.createDataFrame(rows, "page_id long, url string, html string").coalesce(1).withColumns({c: F.lit(1) for c in ("value", "first_id", "payload_digest", "copies", "i", "u", "p")})
    path = common.fresh_path(spark, "arc")
    arc.write_arc(df, path)
    sizes = [len(arc._plain(bytes(r[0]))) for r in spark.read.format("binaryFile").load(path).select("content").collect()]
    assert len(sizes) >= 8 and sorted(sizes)[-2] <= 2 * 50_000 + 2 * 20_500 and max(sizes) < 3_200_000
    got = {(r["page_id"], r["payload_bytes"], r["refers_to"]) for r in arc.archive_pages(spark, df).collect()}
    assert got == {(i, len(h or ""), 2001 if i == 2002 else None) for i, _, h in rows}


def test_arc_to_warc(spark):
    rows = [(5, "http://a b/", "<p>x</p>"), (3, None, "<p>x</p>"), (7, "http://c/", None), (8, "http://d/", ""), (9, "http://e/", "WARC/1.1\r\n\r\nfiledesc://x 1 2 3 4\né"), (5, "http://a b/", "<p>x</p>"), (None, "http://n/", "<p>x</p>"), (2, "u", "z" * 5000)]
    df = spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("ip", F.lit("9"))
    for version in (1, 2):
        got = Counter((r["page_id"], r["payload_bytes"], r["payload_digest"], r["record_type"], r["refers_to"]) for r in arc.archive_pages(spark, df, version=version).collect())
        want = Counter()
        for i, _, h in rows:
            b = (h or "").encode()
            first = min(x for x, _, y in rows if x is not None and (y or "") == (h or ""))
            want[i, len(b), arc.digest32(b), "response" if i == first else "revisit", None if i == first else first] += 1
        assert got == want
    assert arc.archive_pages(spark, df.limit(0)).count() == 0


def test_arc_parsing():
    v1 = (arc.arc_open(1) + "\n" + arc.arc_record(1, 4, "http://x/", "a\n\nb") + "\n" + arc.arc_record(1, None, None, "") + "\n").encode()
    v2 = (arc.arc_open(2) + "\n" + arc.arc_record(2, 4, "http://x/", "a\n\nb", status=404) + "\n").encode()
    a, b = list(arc.parse_arc(v1)), list(arc.parse_arc(v2))
    assert [r["page_id"] for r in a] == [4, None] and a[0]["payload"] == b"a\n\nb" and a[1]["url"] == "about:blank"
    assert b[0]["status"] == 404 and b[0]["payload"] == b"a\n\nb"
    assert arc.iso_date("20010203040506") == "2001-02-03T04:05:06Z" and arc.iso_date("20010203") == "2001-02-03T00:00:00Z"
    record = arc.warc_record(a[0], None, False)
    ((head, block),) = arc.parse_warc(record + b"\r\n\r\n")
    assert head["WARC-Type"] == "response" and block.endswith(b"a\n\nb") and head["WARC-Record-ID"] == arc.record_id("response", 4, a[0]["payload_digest"])
    with pytest.raises(ValueError):
        list(arc.parse_warc(record[:-3]))
    with pytest.raises(ValueError):
        list(arc.parse_arc(b"bad line\n"))


# ---------------------------------------------------------------- 10

def pieces_of(t):
    return set(re.findall(iblt.PIECES, t))


def alike(a, b):
    a, b = pieces_of(a), pieces_of(b)
    return len(a & b) / len(a | b) if a | b else 1.0


def test_fingerprints(docs, none, spark):
    rows = [(i, t) for i, t, *_ in awkward() if i != 11] + [(20 + i, "line %d\n" % i + "\n".join("l%d" % (j + i) for j in range(60 * i))) for i in range(5)]
    df = clash(spark.createDataFrame(rows, "doc_id long, text string"))
    order = sorted(rows, key=lambda r: (r[0] is None, -(r[0] or 0)))
    for bucket_rows in (3, 1000):
        got = {r["doc_id"]: r for r in iblt.edited_fingerprints(df, bucket_rows).collect()}
        assert len(got) == len(rows)
        for j, (i, t) in enumerate(order):
            t, nxt = t or "", order[(j + 1) % len(order)][1] or ""
            h = len(t) // 2
            e = t[: len(t) - h] + nxt[:h]
            r = got[i]
            assert (r["n_chars"], r["edited_sha256"]) == (len(t), hashlib.sha256(e.encode()).hexdigest())
            assert abs(r["near_edited"] - alike(t, e)) < 1e-12 and abs(r["near_next"] - alike(t, nxt)) < 1e-12
        assert got[4]["fingerprint"] == got[5]["fingerprint"] != got[6]["fingerprint"]
    assert iblt.edited_fingerprints(none).count() == 0
    one = iblt.edited_fingerprints(spark.createDataFrame([(1, "ab\ncd")], "doc_id long, text string")).first()
    assert one["near_next"] == 1.0
    assert iblt.edited_fingerprints(docs).count() == len(awkward())


def test_peeling_needs_no_set_comparison(spark, monkeypatch):
    """Differences of all sizes are recovered by sketches alone."""
    df = spark.range(40).select(F.transform(F.sequence(F.lit(1), F.col("id") * 7 + 1), lambda x: F.xxhash64(x, F.lit(1))).alias("a"), F.transform(F.sequence(F.col("id") * 3, F.col("id") * 8), lambda x: F.xxhash64(x, F.lit(1))).alias("b"))
    n = F.ceil((F.size("a") + F.size("b") + 1) / iblt.LOAD)
    with monkeypatch.context() as m:
        m.setattr(iblt, "_exact", lambda pair: F.raise_error(F.lit("sets compared")).cast("struct<plus:int,minus:int>"))
        tried = iblt.difference(F.col("a"), F.col("b"), n)
    for r in df.select("a", "b", tried.alias("d")).collect():
        assert (r["d"]["plus"], r["d"]["minus"]) == (len(set(r["a"]) - set(r["b"])), len(set(r["b"]) - set(r["a"])))


def test_ranges_of_clustered_ids(spark):
    """One far id, one id on a third of the rows and ids in a cluster: ranges stay even, the next row is right."""
    rng = random.Random(4)
    ids = [2**62, None, -(2**63)] + [7] * 150 + rng.sample(range(10**6, 10**6 + 400), 300)
    df = spark.createDataFrame([(i, f"text {j}") for j, i in enumerate(ids)], "doc_id long, text string")
    told = iblt.with_next(df, 20).where("guest = 0").groupBy("bucket").count().collect()
    assert max(r["count"] for r in told) <= 80
    rows = iblt.with_next(df, 20).orderBy("bucket", "guest", "k").collect()
    own = [(r["id"], r["text"]) for r in rows if not r["guest"]]
    assert sorted(own, key=str) == sorted([(i, f"text {j}") for j, i in enumerate(ids)], key=str)
    assert [i for i, _ in own] == sorted(ids, key=lambda i: (i is None, -(i or 0)))
    for j, r in enumerate(rows):
        if r["guest"]:  # the first row of the next range
            after = rows[j + 1] if j + 1 < len(rows) else rows[0]
            assert (r["id"], r["text"]) == (after["id"], after["text"])


def test_likeness_does_not_jump_with_length(spark):
    rng = random.Random(8)
    base = prose(rng, 400)
    texts = [base[:n] for n in range(600, 1800, 20)]  # each a little shorter than the next
    rows = spark.createDataFrame([(-i, t) for i, t in enumerate(texts)], "doc_id long, text string")
    near = {-r["doc_id"]: r["near_next"] for r in iblt.edited_fingerprints(rows).collect()}
    assert min(near[i] for i in range(len(texts) - 1)) >= 0.4
