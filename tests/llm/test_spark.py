"""Operators on small tables with nulls, empty and long texts, ties, repeated rows, no rows and extra columns."""

import collections
import hashlib
import math
import re
import zlib

import pytest
from pyspark.sql import functions as F

from curvewright.llm import bytebpe, columns, language, media, ngramlm, packing, paragraphs, quality, setjoin, simhash, suffixdedup, urlfilter

RANKS, PATTERN = "byte_bpe_multi_50k.tiktoken", None
SCHEMA = "doc_id bigint, text string, lang string, block int, at int, row string, u string, fp string"
PASSAGE = "This passage of many words is shared by several documents, as it was copied from one to the next without a change. "


@pytest.fixture(scope="module")
def docs(spark):
    long = " ".join(f"word{i % 997} tail{i % 31}." for i in range(12_000))
    rows = [
        (1, "alpha beta gamma delta. " + PASSAGE, "en"), (2, PASSAGE + "omega psi chi phi upsilon.", "en"), (3, "mid " + PASSAGE + " end", "en"),
        (4, None, "en"), (5, "", None), (6, " \n\t ", "fr"), (7, "the the the the the the\nthe the the\nthe the the", "en"), (8, long, "fr"), (9, long, "fr"),
        (10, "one", None), (11, "un été à l'île, où ça? Ünï", "fr"), (11, "un été à l'île, où ça? Ünï", "fr"), (None, PASSAGE, "en"), (12, PASSAGE, "en"), (13, PASSAGE, "en"),
    ]
    return spark.createDataFrame([(*r, 1, 2, "x", "y", "z") for r in rows], SCHEMA).repartition(3).cache()


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


@pytest.fixture(scope="module")
def texts(docs):
    return [(r.doc_id, r.text or "") for r in docs.collect()]


def same(rows, want):
    assert collections.Counter(rows) == collections.Counter(want)


def test_bytebpe(docs, empty, texts):
    import base64

    from curvewright import _tokenizer_assets
    import tiktoken

    path, pattern = _tokenizer_assets.path(RANKS), _tokenizer_assets.PATTERN
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(path, "rb"))}
    ref = tiktoken.Encoding("own", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})
    out = bytebpe.decode(bytebpe.encode(docs, path, pattern, chunk_bytes=4096, margin=64), path, pattern).collect()
    import numpy as np

    same([(r.doc_id, bytes(r.ids), bytes(r.decoded)) for r in out], [(d, np.array(ref.encode_ordinary(t), dtype="<u4").tobytes(), t.encode()) for d, t in texts])
    assert bytebpe.encode(empty, path, pattern).count() == 0
    spark = docs.sparkSession
    long = [("漢字かな交じり文、テスト。" * 900), ("Привет, мир! 🙂 " * 700), "é" * 9000, ("a b\u0378c " * 2500), None]
    odd = spark.createDataFrame([(i % 3, t) for i, t in enumerate(long)], "doc_id bigint, text string")
    out = bytebpe.decode(bytebpe.encode(odd, path, pattern, chunk_bytes=4096, margin=64), path, pattern).collect()
    same([(r.doc_id, bytes(r.ids), bytes(r.decoded)) for r in out], [(i % 3, np.array(ref.encode_ordinary(t or ""), dtype="<u4").tobytes(), (t or "").encode()) for i, t in enumerate(long)])


def test_packing(docs, empty, texts):
    from curvewright import _tokenizer_assets
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("word_bpe_49k.json")
    book = Tokenizer.from_file(path)
    rows = packing.pack(docs, path, 2, window_tokens=5000).collect()
    total = collections.Counter()
    for r in rows:
        assert len(r.ids) == 4 * r.length
        total[r.doc_id] += r.length
    want = collections.Counter()
    for d, t in texts:
        want[d] += len(book.encode(t, add_special_tokens=False).ids) + 1
    assert total == want
    by = collections.defaultdict(list)
    for r in rows:
        by[r.sequence_id].append((r.offset, r.length))
    for pieces in by.values():
        at = 0
        for offset, length in sorted(pieces):
            assert offset == at
            at += length
        assert at == 4096 or at & (at - 1) == 0
    assert packing.pack(empty, path, 2).count() == 0


def test_suffix_dedup(docs, empty):
    rows = [(r.doc_id, (r.text or "").encode()) for r in docs.where("doc_id is not null").collect()]
    first = {}
    for d, x in sorted(rows):
        for i in range(len(x) - 49):
            first.setdefault(x[i : i + 50], d)
    want = []
    for d, x in rows:
        gone = bytearray(len(x))
        for i in range(len(x) - 49):
            if first[x[i : i + 50]] < d:
                gone[i : i + 50] = b"\1" * 50
        want.append((d, bytes(b for b, g in zip(x, gone) if not g), len(re.findall(b"\1+", bytes(gone)))))
    for hot, size in ((256, 1 << 20), (3, 60_000)):
        out = suffixdedup.remove_repeats(docs, hot=hot, block_bytes=size, shard_bytes=size // 2, bucket_bytes=size, buckets=2).collect()
        same([(r.doc_id, bytes(r.kept), len(r.spans)) for r in out if r.doc_id is not None], want)
        assert [bytes(r.kept) for r in out if r.doc_id is None] == [PASSAGE.encode()]
    assert suffixdedup.remove_repeats(empty).count() == 0


def _paragraphs(text, least):
    """Words of each paragraph, with the text's words before it: long lines, and short ones joined."""
    out, held, at, seen = [], [], 0, 0
    for line in text.lower().split("\n"):
        words = line.split()
        if not words:
            continue
        if len(words) >= least:
            out.append((seen, words))
            held = []
        else:
            at = at if held else seen
            held = held + words
            if len(held) >= least:
                out.append((at, held))
                held = []
        seen += len(words)
    return out


def test_paragraphs(docs, empty):
    out = {r.doc_id: r for r in paragraphs.repeated(docs, least=5, span=8).groupBy("doc_id").agg(F.min("first_doc").alias("f")).collect()}
    assert {d: out[d].f for d in (2, 3, 9, 12, 13)} == {2: 1, 3: 1, 9: 8, 12: 1, 13: 1}
    assert 1 not in out and 4 not in out and 10 not in out and 11 not in out and None not in out
    near = docs.sparkSession.createDataFrame([(1, "a b c d e f g h i j k l m n o p q r s t u v w x y z."), (2, "a b c d e f g h i j k l m n o p q r s t u v w x y zz."), (3, "q w e r t y u i o p a s d f.")], "doc_id bigint, text string")
    assert [(r.doc_id, r.at, r.size, r.first_doc) for r in paragraphs.repeated(near).where("size > 50").collect()] == [(2, 0, 53, 1)]
    assert paragraphs.repeated(empty).count() == 0


def test_paragraphs_of_repeated_rows_and_keys(spark):
    passage = " ".join(f"word{i}" for i in range(40))
    rows = [(1, passage), (2, passage), (2, passage), (3, "x " + passage + " y"), (3, "no such line here"), (None, passage), (4, passage + "\n" + passage)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string")
    found = paragraphs.covered(paragraphs.repeated(docs)).join(paragraphs.keyed(docs, "doc_id", "text"), "r")
    spans = sorted((r.doc_id, [(s.start, s.length) for s in r.spans]) for r in found.collect())
    n = len(passage)
    assert spans[:2] == [(2, [(0, n)])] * 2 and spans[-1] == (4, [(0, n), (n + 1, n)])
    assert spans[2:3] == [(3, [(0, n + 4)])] and len(spans) == 4  # alike as a line
    apart = docs.where("doc_id < 3").union(spark.createDataFrame([(5, " ".join(f"own{i}" for i in range(60)) + " " + passage + " y")], docs.schema))
    (row,) = paragraphs.repeated(apart).where("doc_id = 5").groupBy().agg(F.min("at").alias("at"), F.max(F.col("at") + F.col("size")).alias("upto")).collect()
    lead = len(" ".join(f"own{i}" for i in range(60))) + 1
    assert lead <= row.at and row.upto <= lead + n and row.upto - row.at >= n // 2


def test_paragraphs_by_jaccard(spark):
    """Classes against brute force over all pairs; removed are all but the first of each."""
    import random

    rnd, rows, least = random.Random(3), [], 20
    for base in range(60):
        words = [f"w{rnd.randrange(4000)}" for _ in range(rnd.choice([22, 40, 80, 160]))]
        for _ in range(4):
            copy = list(words)
            for _ in range(rnd.randint(0, max(1, len(words) // 35))):
                copy[rnd.randrange(len(copy))] = f"x{rnd.randrange(5000)}"
            rows.append((len(rows), f"heading {len(rows)}\n" + " ".join(copy) + "\n" + " ".join(f"own{len(rows)}n{i}" for i in range(25))))
    rnd.shuffle(rows)
    held = {(d, at): {tuple(w[i : i + 5]) for i in range(len(w) - 4)} for d, t in rows for at, w in _paragraphs(t, least)}
    pairs = [(a, b) for a in held for b in held if a < b and len(held[a] & held[b]) >= 0.8 * len(held[a] | held[b])]
    assert len(pairs) > 120 and sum(held[a] != held[b] for a, b in pairs) > 80
    want = _components(pairs, held)
    goes = {k for k in held if want[k] != k}
    docs = spark.createDataFrame(rows, "doc_id bigint, text string").repartition(3)
    found = paragraphs.Units([t.encode() for _, t in rows], 5, least, 25)
    assert found.n_paragraphs == len(held)
    places = {(rows[d][0], int(at)) for d, at in zip(found.of[: found.n_paragraphs], found.at[: found.n_paragraphs])}
    text = dict(rows)
    start_of = {(d, len(text[d].encode()[:at].split())): (d, at) for d, at in places}
    out = paragraphs.repeated(docs)
    ends = {(rows[d][0], int(at)): int(n) for d, at, n in zip(found.of[: found.n_paragraphs], found.at[: found.n_paragraphs], found.size[: found.n_paragraphs])}
    got = {(r.doc_id, r.at) for r in out.collect() if ends.get((r.doc_id, r.at)) == r.size}
    gone = {start_of[k] for k in goes}
    assert not got - gone  # nothing that no other paragraph is like
    assert len(got) >= 0.97 * len(gone)
    # no pair that agrees on a band is lost, so what is missed is what bands miss
    assert setjoin.bands_for(0.8, 0.99) == 9 and (1 - 0.8**4) ** 9 < 0.01 < (1 - 0.8**4) ** 8


def test_shared_passages_are_always_found():
    import random

    import numpy as np

    rnd = random.Random(4)
    for trial in range(200):
        n = 25
        common = [f"p{rnd.randrange(50)}" for _ in range(2 * n - 1)]
        texts = [" ".join([f"{side}{rnd.randrange(9)}" for _ in range(rnd.randrange(60))] + common + [f"{side}{rnd.randrange(9)}" for _ in range(rnd.randrange(60))]).encode() for side in "ab"]
        both = paragraphs.Units(texts, 5, 10_000, n)
        assert set(both.hash[both.of == 0].tolist()) & set(both.hash[both.of == 1].tolist())
        alone = [paragraphs.Units([t], 5, 10_000, n) for t in texts]
        assert [set(x.hash.tolist()) for x in alone] == [set(both.hash[both.of == i].tolist()) for i in (0, 1)]
        # passages of a text leave no gap
        assert all(np.all(np.diff(x.start) <= n) for x in alone)


def test_simhash(docs, empty, texts):
    out = simhash.near_duplicates(docs).collect()
    want = {}
    keyed = [(d, simhash.fingerprint(t.encode(), 3)) for d, t in texts]
    groups = {fp: {fp} for _, fp in keyed}
    for _, a in keyed:
        for _, b in keyed:
            if bin((a ^ b) & (1 << 64) - 1).count("1") <= 3 and groups[a] is not groups[b]:
                joined = groups[a] | groups[b]
                for fp in joined:
                    groups[fp] = joined
    for d, fp in keyed:
        want[d] = min(k for k, f in keyed if f in groups[fp] and k is not None)
    same([(r.doc_id, r.component_id) for r in out], [(d, want[d]) for d, _ in keyed])
    assert simhash.near_duplicates(empty).count() == 0


def test_media(docs, empty, texts, spark):
    from curvewright.session import materialize, scratch_path

    folder = scratch_path(spark, "media-test")
    index = materialize(media.store(docs, folder), "media-index")
    found = media.read_features(media.read_headers(index, folder), folder)
    out = media.digests(docs).join(found, "digest").collect()
    want = [(d, len(t.encode()), hashlib.sha256(media.padded(t.encode())).hexdigest(), zlib.crc32(media.padded(t.encode())[-16:])) for d, t in texts]
    same([(r.doc_id, r.n_bytes, r.payload_sha256, r.tail_crc32) for r in out], want)
    assert index.count() == len({media.padded(t.encode()) for _, t in texts})
    assert media.store(empty, scratch_path(spark, "media-none")).count() == 0


def test_language(docs, empty, texts):
    names, table = language.learn(docs, lambda key: F.lit(True))
    assert names == ["en", "fr"]
    out = language.identify(docs, (names, table)).collect()
    assert len(out) == len(texts)
    for r in out:
        text = dict(texts).get(r.doc_id, "")
        assert 0 <= r.score <= 1 and (r.lang_pred == "und") == (not any(c.isalpha() for c in text))
    none = language.learn(empty, lambda key: F.lit(True))
    assert {r.lang_pred for r in language.identify(docs, none).collect()} == {"und"}
    assert language.identify(empty, (names, table)).count() == 0


def _mixed(at, each, weights):
    """Weights by EM over tokens, one by one, as the operator smooths them."""
    for _ in range(100):
        mass = {b: [0.01] * len(w) for b, w in weights.items()}
        for b, e in zip(at, each):
            shares = [w * x for w, x in zip(weights[b], e)]
            for i, x in enumerate(shares):
                mass[b][i] += x / max(sum(shares), 1e-300)
        if 0 in mass:
            mass[0][0] = 0.0
        now = {b: [x / sum(m) for x in m] for b, m in mass.items()}
        moved = max(abs(x - y) for b in now for x, y in zip(now[b], weights[b]))
        weights = now
        if moved < 1e-7:
            break
    return weights


def _bucket(n):
    return 0 if n < 1 else 1 + math.ceil(math.log2(n))


def _brute_scores(words, trains, order):
    """log10 probabilities of all texts by deleted interpolation, with dictionaries and loops."""
    padded = [["<s>"] * (order - 1) + w for w in words]
    count = [collections.Counter(tuple(w[i - n : i + 1]) for w, t in zip(padded, trains) if t for i in range(order - 1, len(w))) for n in range(order)]
    total, known, texts = sum(count[0].values()), len(count[0]), sum(trains)
    seen = lambda context: texts if set(context) == {"<s>"} else count[len(context) - 1][tuple(context)]

    def estimate(w, i, n, minus):
        context = seen(w[i - n : i]) - minus
        return (count[n][tuple(w[i - n : i + 1])] - minus) / context if context > 0 else 0.0

    def three(w, i, minus):
        return estimate(w, i, 1, minus), (count[0][(w[i],)] - minus) / max(total - minus, 1), 1 / (known + 1)

    places = [(w, i) for w, t in zip(padded, trains) if t for i in range(order - 1, len(w))]
    at = [_bucket(seen(w[i - 1 : i]) - 1) for w, i in places]
    weights = [_mixed(at, [three(w, i, 1) for w, i in places], {b: [1 / 3] * 3 if b else [0.0, 0.5, 0.5] for b in range(66)})]

    def chance(w, i, upto, minus):
        p = sum(x * y for x, y in zip(weights[0][_bucket(seen(w[i - 1 : i]) - minus)], three(w, i, minus)))
        for n in range(2, upto):
            own = weights[n - 1][_bucket(seen(w[i - n : i]) - minus)]
            p = own[0] * estimate(w, i, n, minus) + own[1] * p
        return p

    for n in range(2, order):
        at = [_bucket(seen(w[i - n : i]) - 1) for w, i in places]
        each = [(estimate(w, i, n, 1), chance(w, i, n, 1)) for w, i in places]
        weights.append(_mixed(at, each, {b: [0.5, 0.5] if b else [0.0, 1.0] for b in range(66)}))
    return [sum(math.log10(chance(w, i, order, 0)) for i in range(order - 1, len(w))) for w in padded]


def _plain_mixture(logs, counts, rounds=12):
    """Proportions by EM and the log-likelihood, over (slot, count) pairs with loops."""
    k = len(next(iter(logs.values())))
    share, total = [1 / k] * k, sum(counts.values())
    if k > 1:
        for _ in range(rounds):
            now = [0.0] * k
            for slot, n in counts.items():
                parts = [p * math.exp(x) for p, x in zip(share, logs[slot])]
                for i, x in enumerate(parts):
                    now[i] += n * x / sum(parts) / total
            moved = max(abs(a - b) for a, b in zip(now, share))
            share = now
            if moved < 1e-4:
                break
    return share, sum(n * math.log(sum(p * math.exp(x) for p, x in zip(share, logs[slot]))) for slot, n in counts.items())


def test_language_by_brute_force(spark):
    """Learning, EM and the choice of the language set against loops over dictionaries."""
    import random

    rnd = random.Random(6)
    words = {"aa": ["alba", "nasa", "rana", "lasa", "bana"], "oo": ["soro", "toro", "moro", "vlo", "koro"], "ii": ["zini", "fiti", "gimi", "wix", "pili"]}
    talk = lambda *langs, n: " ".join(rnd.choice(words[rnd.choice(langs)]) for _ in range(n))
    rows = [(i, talk(lang, n=40), lang) for i, lang in enumerate(["aa", "oo", "ii"] * 10)]
    rows += [(100, talk("aa", n=60) + " " + talk("oo", n=30), None), (101, talk("aa", "oo", "ii", n=90), None), (102, "rana", None), (103, "12 34", None), (104, None, None)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, lang string").repartition(3)
    names, table = language.learn(docs, lambda key: F.lit(True))
    tally = {lang: collections.Counter() for lang in names}
    for _, text, lang in rows:
        if lang:
            tally[lang].update(language.trigram_slots(text).tolist())
    whole = {lang: sum(c.values()) + 0.5 * language.SLOTS for lang, c in tally.items()}
    log = lambda slot, lang: math.log((tally[lang][slot] + 0.5) / whole[lang])
    out = {r.doc_id: r for r in language.identify(docs, (names, table)).collect()}
    for key, text, _ in rows:
        counts = collections.Counter(language.trigram_slots(text or "").tolist())
        if not counts:
            assert (out[key].lang_pred, out[key].score, out[key].languages) == ("und", 0.0, [])
            continue
        share, _ = _plain_mixture({s: [log(s, n) for n in names] for s in counts}, counts)
        ranked = sorted(range(3), key=lambda i: -share[i])
        ranked = ranked[: max(1, sum(share[i] >= 0.1 for i in ranked))]
        fits = []
        for k in range(1, len(ranked) + 1):
            some = [names[i] for i in ranked[:k]]
            p, fit = _plain_mixture({s: [log(s, n) for n in some] for s in counts}, counts)
            fits.append((fit - 5.0 * (k - 1) * math.log(sum(counts.values()) + 1), sorted(zip(p, some), reverse=True)))
        best = max(fits, key=lambda f: f[0])[1]
        assert out[key].lang_pred == best[0][1] and out[key].score == pytest.approx(best[0][0], abs=1e-3) and out[key].languages == [n for _, n in best]
    assert out[100].languages == ["aa", "oo"] and len(out[101].languages) == 3 and out[102].lang_pred == "aa"


def test_quality_posterior_by_brute_force(spark):
    """Votes, EM and posterior against loops over documents."""
    import random

    rnd = random.Random(2)
    rows = []
    for i in range(60):
        good = i % 3
        line = lambda: " ".join(rnd.choice(["plain", "words", "in", "some", "order", "here", "and", "there"]) + str(rnd.randrange(200) if not good else "") for _ in range(12))
        text = "\n".join(line() for _ in range(12 if good else 3))
        rows.append((i, text if good else (text.upper() + " !! # $$ " * rnd.randrange(9)) * rnd.choice([1, 2])))
    out = quality.judged(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()
    say = lambda x, good, bad: 0 if x is None else 1 if good(x) else -1 if bad(x) else 0
    part = lambda a, b: a / b if b else None

    def votes(r):
        return (
            say(r.n_words, lambda x: x >= 100, lambda x: x < 50), say(part(r.word_chars, r.n_words), lambda x: 3.5 <= x <= 6.0, lambda x: x < 3.0 or x > 6.3),
            say(part(r.n_symbols, r.n_words), lambda x: x == 0, lambda x: x > 0.1), say(part(r.n_marks, r.word_chars), lambda x: x < 0.08, lambda x: x > 0.18),
            say(part(r.n_capitals, r.word_chars), lambda x: x < 0.1, lambda x: x > 0.3), say(part(r.n_exclaims, r.n_words), lambda x: x < 0.02, lambda x: x > 0.2),
            say(part(r.n_dup_lines, r.n_lines), lambda x: x == 0, lambda x: x > 0.3), say(part(r.n_repeat_words, r.n_words), lambda x: x < 0.1, lambda x: x > 0.3),
        )

    cast = [votes(r) for r in out]
    assert cast == [tuple(r[f"v_{n}"] for n in quality.RULES) for r in out] and len(set(cast)) > 4
    start = ({1: 0.8, 0: 0.15, -1: 0.05}, {1: 0.4, 0: 0.2, -1: 0.4})
    odds, share = [[dict(start[0]), dict(start[1])] for _ in quality.RULES], 0.8

    def chance(vote):
        sides = [p * math.prod(o[i][v] for o, v in zip(odds, vote)) for i, p in ((0, share), (1, 1 - share))]
        return sides[0] / sum(sides)

    for _ in range(200):
        soft = [chance(v) for v in cast]
        moved = abs(sum(soft) / len(soft) - share)
        share = min(max(sum(soft) / len(soft), 1e-6), 1 - 1e-6)
        odds = [[
            {v: (sum(p if i == 0 else 1 - p for p, vote in zip(soft, cast) if vote[j] == v) + 2 * start[i][v]) / (sum(p if i == 0 else 1 - p for p in soft) + 2) for v in (1, 0, -1)}
            for i in (0, 1)] for j in range(len(odds))]
        if moved < 1e-9:
            break
    for r, vote in zip(out, cast):
        assert r.quality == pytest.approx(chance(vote), abs=1e-6)
        assert r.kept == (not r.base_failed and chance(vote) >= 0.5)


def test_scores(docs, empty, texts):
    out = ngramlm.score(docs, lambda key: columns.fold(key, 7) != 2, block_bytes=40_000, bucket_bytes=100_000, buckets=3).collect()
    words = lambda t: [*re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t)), "\n"]
    trains = lambda d: d is not None and zlib.crc32(str(d).encode()) % 7 != 2
    count = collections.Counter(w for d, t in texts if trains(d) for w in words(t))
    n, v = sum(count.values()), len(count)
    assert len(out) == len(texts)
    by = dict(texts)
    for r in out:
        w = words(by[r.doc_id])
        base = sum(math.log10((count[x] + 1) / (n + v + 1)) for x in w)
        assert (r.train, r.n_tokens, r.n_known, r.train_tokens) == (trains(r.doc_id), len(w), sum(count[x] > 0 for x in w), n)
        assert r.base_score == pytest.approx(base) and -1e9 < r.score < 0
    assert ngramlm.score(empty, lambda key: F.lit(True)).count() == 0
    alone = ngramlm.score(docs, lambda key: F.lit(False)).collect()
    assert {r.n_known for r in alone} == {0} and all(r.score == pytest.approx(0.0) for r in alone)


@pytest.mark.parametrize("order", [2, 3])
def test_scores_by_brute_force(spark, order):
    import random

    rnd = random.Random(5)
    # counts stay under the classes' exact part, so that learning sees them unrounded
    rows = [(d, " ".join(rnd.choice("abcdefghijklmnopqrstuvwxyz") + rnd.choice("xyz") for _ in range(rnd.randrange(12)))) for d in range(30)]
    trains = [zlib.crc32(str(d).encode()) % 7 != 2 for d, _ in rows]
    want = _brute_scores([t.split() + ["\n"] for _, t in rows], trains, order)
    docs = spark.createDataFrame(rows, "doc_id bigint, text string").repartition(3)
    out = ngramlm.score(docs, lambda key: columns.fold(key, 7) != 2, order=order, block_bytes=300, bucket_bytes=500, buckets=2).collect()
    # the end token alone comes often enough to be rounded, as are chances between orders
    assert {r.doc_id: r.score for r in out} == pytest.approx({d: s for (d, _), s in zip(rows, want)}, rel=0.01)


def test_model_is_a_distribution():
    import numpy as np

    weights = np.array([[0.0, 0.5, 0.5]] * 66)
    weights[1:] = (0.6, 0.3, 0.1)
    pairs, singles = np.array([3, 1, 0, 0]), np.array([5, 2, 2, 0])  # a vocabulary of three and the unknown word
    p = (weights[1] @ ngramlm.estimates(np.full(4, 4), pairs, singles, 9, 3))
    assert p.sum() == pytest.approx(1.0)


def test_quality(docs, empty, texts):
    out = quality.judged(docs).collect()
    want = []
    for d, t in texts:
        w = re.findall(r"[^\x20\x09-\x0D]+", t)
        grams = collections.Counter(tuple(w[i : i + 3]) for i in range(len(w) - 2))
        covered = {j for i in range(len(w) - 2) if grams[tuple(w[i : i + 3])] > 1 for j in (i, i + 1, i + 2)}
        lines = [x for x in t.split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
        want.append((d, len(w), sum(map(len, w)), sum(c in quality.SYMBOLS for c in t), len(lines) - len(set(lines)), len(covered), len(w) < 50 or 100 * len(covered) > 50 * len(w)))
    same([(r.doc_id, r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words, r.base_failed) for r in out], want)
    assert all(not (r.base_failed and r.kept) for r in out)
    assert quality.judged(empty).count() == 0


def test_url_filter(spark):
    rows = [(1, "https://WWW.Example.org/es/1?x#y"), (2, "http://a.example.org/en/12"), (3, "http://b.com/fr/x"), (4, "ftp://spam.net/z"), (5, None), (6, "no scheme"), (7, "x://"), (8, "http://org"), (8, "http://org/"), (9, "http://notexample.org/es/"), (10, "http://c.net?q=/de/")]
    pages = spark.createDataFrame([(*r, "k", "v") for r in rows], "page_id bigint, url string, key string, keys string")
    listed = spark.createDataFrame([("spam.net",), ("never.seen",)], "key string")
    want = [(1, "www.example.org", "/es/1", "example.org/es/", "block"), (2, "a.example.org", "/en/12", "example.org/en/1", "block"), (3, "b.com", "/fr/x", "com/fr/", "allow"), (4, "spam.net", "/z", None, "block"), (5, "", "", None, "allow"), (6, "", "", None, "allow"), (7, "", "", None, "allow"), (8, "org", "", None, "allow"), (8, "org", "/", "org/", "allow"), (9, "notexample.org", "/es/", "org/", "allow"), (10, "c.net", "", None, "allow")]
    for most in (64 << 20, 40):  # one cascade, and several asked in turn
        out = urlfilter.judge(pages, "page_id", "url", urlfilter.RULES["allow"], urlfilter.RULES["block"], listed, most)
        same([tuple(r) for r in out.collect()], want)
    assert urlfilter.judge(pages.limit(0), "page_id", "url", ["org/"], [], listed).count() == 0


def test_url_rules_are_the_contracts(spark, tmp_path):
    duckdb = pytest.importorskip("duckdb")
    want = {"org/": "allow", "example.org/es/": "block", "example.org/en/1": "block", "com/fr/": "allow", "com/de/": "block"}
    assert {r: word for word, rules in urlfilter.RULES.items() for r in rules} == want
    # each rule on a row of its own, and an allowed path of a host that is on the list
    rows = [*enumerate(f"http://x.{r}1" for r in want), (5, "http://spam.com/fr/")]
    spark.createDataFrame([(i, u) for i, u in rows], "page_id bigint, url string").coalesce(1).write.parquet(str(tmp_path / "pages.parquet"))
    out = [tuple(r) for r in urlfilter.op1_url_filter(spark, str(tmp_path)).select("page_id", "rule", "verdict").collect()]
    same(out, [*((i, r, word) for i, (r, word) in enumerate(want.items())), (5, "com/fr/", "allow")])
    one = duckdb.connect()
    one.execute(f"CREATE VIEW pages AS SELECT * FROM read_parquet('{tmp_path}/pages.parquet/*.parquet')")
    same([(r[0], r[3], r[4]) for r in one.execute(urlfilter.OP1_SQL).fetchall()], out)


def test_cascade_levels(spark):
    keys = spark.range(3000).select(F.concat(F.lit("k"), F.col("id")).alias("key"), (F.col("id") % 3 == 0).alias("listed"))
    one = urlfilter.build(keys.where("listed").select("key"), keys.select("key"))
    assert len(one.levels) > 2
    held = keys.select("listed", urlfilter.member_column(one, spark, F.array("key"))[0].alias("said"))
    assert held.where("listed <> said").count() == 0
    assert urlfilter.parts_for(1000, 3000, 100) > 1 == urlfilter.parts_for(1000, 3000, 1 << 20)
    several = urlfilter.asked(keys.withColumn("keys", F.array("key")), "keys", "said", keys.where("listed").select("key"), keys.select("key"), 400)
    assert several.where("listed <> said[0]").count() == 0 < several.count()


def test_very_long_urls(spark):
    long = "http://" + "a." * 300 + "example.org/es/" + "x" * 100_000
    pages = spark.createDataFrame([(1, long), (2, "http://" + "b" * 100_000), (3, "://" * 30_000)], "page_id bigint, url string")
    out = urlfilter.judge(pages, "page_id", "url", urlfilter.RULES["allow"], urlfilter.RULES["block"], spark.createDataFrame([], "key string")).collect()
    assert {(r.page_id, r.rule, r.verdict) for r in out} == {(1, "example.org/es/", "block"), (2, None, "allow"), (3, None, "allow")}


def _jaccard_pairs(texts):
    sets = {d: {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} for d, w in ((d, re.sub("[A-Z]", lambda m: m[0].lower(), t).split()) for d, t in texts.items())}
    return [(a, b) for a in sets for b in sets if a < b and len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b])]


def _without_repeats(rows):
    """Texts (bytes) without the 50-byte strings that start in a row of smaller key."""
    first = {}
    for d, x in sorted(rows):
        for i in range(len(x) - 49):
            first.setdefault(x[i : i + 50], d)
    out = []
    for d, x in rows:
        gone = bytearray(len(x))
        for i in range(len(x) - 49):
            if first[x[i : i + 50]] < d:
                gone[i : i + 50] = b"\1" * 50
        out.append((d, bytes(b for b, g in zip(x, gone) if not g)))
    return out


def test_pipeline(spark):
    """Every stage on the smallest table, against a plain version of what it decides."""
    import corpus_pipeline
    from curvewright.session import materialize

    sf = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    kept = docs
    for name, stage in corpus_pipeline.STAGES[:-1]:
        after = materialize(stage(spark, kept, sf), name)
        assert after.schema.names == docs.schema.names
        was, now = ({r.doc_id: r.text for r in x.collect()} for x in (kept, after))
        assert set(now) <= set(was)
        if name == "language_id":
            found = language.identify(kept, language.learn(kept, lambda key: F.lit(True))).collect()
            assert set(now) == {r.doc_id for r in found if r.lang_pred != "und" and r.score >= 0.5}
        if name == "quality_rules":
            assert set(now) == {r.doc_id for r in quality.judged(kept).collect() if r.kept} and len(now) > 0.6 * len(was)
        if name == "simhash_near_dedup":
            want = _components(_jaccard_pairs(was), was)
            assert set(now) == {d for d in was if want[d] == d} and len(now) < len(was)
        if name == "suffix_array_dedup":
            want = {d: x.decode("utf-8", "ignore") for d, x in _without_repeats([(d, t.encode()) for d, t in was.items()])}
            assert now == {d: t for d, t in want.items() if t.strip(" ")}
        else:
            assert all(now[d] == was[d] for d in now)
        kept = after
    pieces = corpus_pipeline.STAGES[-1][1](spark, kept, sf)
    assert pieces.select("doc_id").distinct().count() == kept.count()


def test_pipeline_stages_on_odd_rows(spark, docs, empty):
    """Nulls, repeated rows and keys, no rows, and extra columns with names that stages use."""
    import corpus_pipeline

    filler = " ".join(f"word{i % 40}" for i in range(120))
    other = " ".join(f"tail{i % 37} of it" for i in range(60))
    rows = [(None, filler), (1, filler), (1, other), (2, other), (2, other), (None, other + " and more at the very end"), (3, None), (4, ""), (None, None)]
    odd = spark.createDataFrame([(d, t, "en", "src", 7, "x", "y", 1) for d, t in rows], "doc_id bigint, text string, lang string, source string, n_chars bigint, r string, u string, component_id int")
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, odd, "")
        assert out.schema.names == odd.schema.names
        got = collections.Counter((r.doc_id, r.text) for r in out.collect())
        assert not got - collections.Counter(rows)
        if name == "language_id":
            assert got == collections.Counter((d, t) for d, t in rows if t)
        if name == "simhash_near_dedup":
            assert got == collections.Counter([(1, filler), (1, other), (3, None)])
        if name == "suffix_array_dedup":
            assert got == collections.Counter([(None, filler), (1, filler), (1, other), (None, other + " and more at the very end")])
        assert stage(spark, odd.limit(0), "").count() == 0
    assert corpus_pipeline.STAGES[-1][1](spark, odd, "").agg(F.sum("length")).first()[0] > len(rows)
    assert corpus_pipeline.STAGES[-1][1](spark, odd.limit(0), "").count() == 0


def _components(edges, nodes):
    root = {d: d for d in nodes}

    def find(d):
        while root[d] != d:
            d = root[d]
        return d

    for a, b in edges:
        a, b = find(a), find(b)
        root[max(a, b)] = min(a, b)
    return {d: find(d) for d in nodes}


def test_near_duplicates_by_jaccard(spark):
    import random

    rnd, rows = random.Random(8), []
    for base in range(40):
        words = [f"w{rnd.randrange(5000)}" for _ in range(rnd.choice([3, 30, 60, 150, 400]))]
        for _ in range(5):
            copy = list(words)
            for _ in range(rnd.randint(0, max(1, len(words) // 40))):
                copy[rnd.randrange(len(copy))] = f"x{rnd.randrange(5000)}"
            rows.append((len(rows), " ".join(copy) + (" the same closing line of nine words for all" if base % 4 == 0 else "")))
    sets = {d: {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} for d, w in ((d, t.split()) for d, t in rows)}
    pairs = [(a, b) for a in sets for b in sets if a < b and len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b])]
    prints = {d: simhash.fingerprint(t.encode(), 5) for d, t in rows}
    assert sum(bin((prints[a] ^ prints[b]) & (1 << 64) - 1).count("1") > 3 for a, b in pairs) > len(pairs) // 3
    want = _components(pairs, sets)
    docs = spark.createDataFrame(rows, "doc_id bigint, text string").repartition(3)
    assert {r.doc_id: r.component_id for r in simhash.alike(docs, 0.8).collect()} == want


def test_rare_language_is_learned(spark):
    rows = [(i, "plain words in a row", "en") for i in range(400)] + [(1000, "des mots en rang", "fr")]
    names, _ = language.learn(spark.createDataFrame(rows, "doc_id bigint, text string, lang string"), lambda key: F.lit(True), sample_docs=8)
    assert names == ["en", "fr"]
