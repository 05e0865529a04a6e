"""Parts of the operators against plain versions of themselves."""

import base64
import collections
import random

import numpy as np
from curvewright import _tokenizer_assets
import pytest
import tiktoken
import xxhash

from curvewright.llm import blocks, bytebpe, induced, language, media, ngramlm, packing, paragraphs, setjoin, simhash, urlfilter

RANKS, PATTERN = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.PATTERN


@pytest.fixture(scope="module")
def reference():
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(RANKS, "rb"))}
    return tiktoken.Encoding("own", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens={})


TEXTS = ["", " ", "a", "it's  all\n\n fine, they'll see 123 456!", "Ünï çödé ß 日本語 テキスト", "  lead\ttabs\r\nand\x0bmore   ", "x" * 3000, "🙂🙂 mixed 🙃", "<|endoftext|> is text", "\x85 next \xa0line"]


def test_encoding_is_the_librarys(reference):
    book = bytebpe.codec(RANKS, PATTERN)
    for text in TEXTS:
        ids = book.encode(text)
        assert ids.tolist() == reference.encode_ordinary(text)
        assert book.decode(ids.tobytes()) == text.encode()


def test_chunks_are_stitched(reference):
    book = bytebpe.codec(RANKS, PATTERN)
    rnd = random.Random(5)
    for trial in range(30):
        text = "".join(rnd.choice(["the ", "an", "é", "  ", "\n", "ing ", "12", "'ll", "—", "q" * 40]) for _ in range(400))
        raw, size, margin, parts = text.encode(), 200, rnd.choice([8, 30]), []
        for at in range(0, len(raw), size):
            a, b = max(0, at - margin), min(len(raw), at + size + margin)
            skip, piece = bytebpe.trimmed(raw[a:b], a == 0, b == len(raw))
            pieces = book.split(piece)
            ids = book.pretoken_ids(pieces)
            parts.append({"start": a + skip, "ends": a + skip + np.cumsum([len(p.encode()) for p in pieces]), "counts": np.array([len(x) for x in ids]), "ids": np.array([i for x in ids for i in x], dtype=np.uint32)})
        assert bytebpe.joined(parts, book).tolist() == reference.encode_ordinary(text)


def test_word_ids_are_the_librarys():
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("word_bpe_49k.json")
    full = Tokenizer.from_file(path)
    book = packing.words(path)
    rnd = random.Random(7)
    some = ["".join(rnd.choice("abcdefghijklmnopqrstuvwxyzéüß.,'!-#5 ") for _ in range(60)) for _ in range(300)]
    for text in TEXTS + some + ["don't we'll a.b ...", "a\x1cb", "ÀÉ İ ǅ", "a <|endoftext|> b", "<|startoftext|>x<|ENDOFTEXT|>", "é <|startoftext|>"]:
        assert book.ids(text).tolist() == full.encode(text, add_special_tokens=False).ids, text


def test_nnls_meets_its_conditions():
    rng = np.random.default_rng(3)
    for _ in range(20):
        a, b = rng.random((12, 30)), rng.random(12)
        x = packing.nnls(a, b)
        slope = a.T @ (b - a @ x)
        assert (x >= 0).all() and slope.max() < 1e-6 and np.abs(slope[x > 0]).max(initial=0) < 1e-6


def test_packer_places_everything_once():
    rnd, rows = random.Random(2), []
    packer = packing.Packer(rows.append, 256, 16, 3)
    docs = [np.arange(rnd.choice([1, 5, 90, 256, 700])) for _ in range(500)]
    for lo in range(0, 500, 120):
        packer.window([packing.Piece(i, docs[i], 0, len(docs[i])) for i in range(lo, min(500, lo + 120))])
    packer.close()
    seen = collections.defaultdict(list)
    for row in rows:
        size = sum(map(len, row))
        assert size == 256 or size & (size - 1) == 0
        for p in row:
            seen[p.doc].append((p.start, p.ids))
    for i, doc in enumerate(docs):
        assert np.concatenate([ids for _, ids in sorted(seen[i], key=lambda p: p[0])]).tolist() == doc.tolist()


def test_suffix_order_and_shared_lengths():
    rnd = random.Random(1)
    for _ in range(150):
        text = bytes(rnd.choice(range(1, rnd.choice([2, 3, 9]))) for _ in range(rnd.randint(1, 150)))
        text += b"\0" + text[: rnd.randint(0, len(text))] + b"\0"
        cap, out = rnd.choice([5, 20, 200]), []
        induced.suffix_order(np.frombuffer(text, np.uint8), cap, lambda p, n: out.append((p.copy(), n.copy())), rnd.choice([1 << 28, 64]))
        pos = np.concatenate([p for p, _ in out]).tolist()
        lcp = np.concatenate([n for _, n in out]).tolist()
        assert sorted(pos) == list(range(len(text)))
        for i in range(1, len(pos)):
            a, b = text[pos[i - 1] :][:cap], text[pos[i] :][:cap]
            same = next((k for k, (x, y) in enumerate(zip(a, b)) if x != y), min(len(a), len(b)))
            assert a >= b and lcp[i] == same


def test_packed_arrays_return():
    rng = np.random.default_rng(1)
    for n in (0, 1, 1000):
        v = np.sort(rng.integers(0, 2**63, n).astype(np.uint64))
        assert (blocks.unpack_sorted(blocks.pack_sorted(v)) == v).all() and (blocks.unpack(blocks.pack(v), np.uint64) == v).all()


def test_words_hash_alike_wherever_they_are(monkeypatch):
    monkeypatch.setattr(ngramlm, "SLAB", 64)
    texts = [b"", b"One two  one\tTWO", b"   ", b"long " * 50 + b"x" * 200, b"two"]
    toks, lengths = ngramlm.tokens(texts)
    words = [w.lower() for t in texts for w in [*t.split(), None and b""] if w]
    assert lengths.tolist() == [len(t.split()) + 1 for t in texts]
    plain = toks[toks != ngramlm.END].tolist()
    assert len(plain) == len(words) and len(dict(zip(words, plain))) == len(set(plain))
    assert all(dict(zip(words, plain))[w] == h for w, h in zip(words, plain))


def test_fingerprint_by_bits():
    text = "The cat sat on the mat and THE cat ran"
    words = text.lower().encode().split()
    h = [xxhash.xxh64_intdigest(b" ".join(words[i : i + 3]), 42) for i in range(len(words) - 2)]
    want = sum(1 << b for b in range(64) if sum(x >> b & 1 for x in h) * 2 > len(h))
    assert simhash.fingerprint(text.encode(), 3) & (1 << 64) - 1 == want
    assert simhash.fingerprint(b" \n", 3) == 0 == simhash.fingerprint(b"", 3)
    assert simhash.fingerprint(b"Two words", 3) & (1 << 64) - 1 == xxhash.xxh64_intdigest(b"two words", 42)
    assert len(simhash.ball(32, 1)) == 33


def test_png_returns_the_payload():
    for text in (b"", b"x", b"y" * 192, "é".encode() * 5000):
        payload = media.padded(text)
        assert len(payload) % 192 == 0 and payload.startswith(text)
        image = media.from_png(media.to_png(payload))
        assert image.tobytes() == payload and media.features(image) == media.features(image.copy())
    with pytest.raises(ValueError):
        media.png_header(b"not an image at all, really, no no")


def test_mixture_finds_both_languages():
    slots = {k: language.trigram_slots(t * 20) for k, t in {"a": "the quick brown fox jumps over ", "b": "der schnelle braune fuchs springt über "}.items()}
    table = np.full((language.SLOTS, 2), 0.01)
    for j, s in enumerate(slots.values()):
        np.add.at(table[:, j], s, 1)
    table = np.log(table / table.sum(axis=0))
    both, share = language.mixture(table, np.concatenate(list(slots.values())), 0.1, 5.0)
    assert sorted(both.tolist()) == [0, 1] and 0.3 < share.min() <= share.max() < 0.7
    one, share = language.mixture(table, slots["b"], 0.1, 5.0)
    assert one.tolist() == [1] and share.tolist() == [1.0]
    assert len(language.trigram_slots("123 !?")) == 0


def test_cascade_is_exact_where_it_was_built():
    rng = np.random.default_rng(4)
    h = rng.integers(0, 2**63, (2, 64)).astype(np.int64)
    words = np.zeros(8, np.uint64)
    at = urlfilter.positions(h[0], h[1], 512, 2).ravel()
    np.bitwise_or.at(words, (at >> np.uint64(6)).astype(int), np.uint64(1) << (at & np.uint64(63)))
    one = urlfilter.Cascade([(512, 2, words)])
    assert one.passes(0, h[0], h[1]).all() and one.member([(h[0], h[1])]).all()


def test_paragraph_bounds():
    text = "One two three\n\nfour five\nA line that has seven words here\nlast\nwords of\nthe text go together\nleft over".encode()
    p = paragraphs.Units([text, b"", b"of five words, all alone"], 5, 5, 6)
    spans = [(d, [text, b"", b"of five words, all alone"][d][a : a + n].decode()) for d, a, n in zip(p.of[: p.n_paragraphs], p.at, p.size)]
    assert spans == [(0, "One two three\n\nfour five"), (0, "A line that has seven words here"), (0, "last\nwords of\nthe text go together"), (2, "of five words, all alone")]
    assert p.shingles(np.arange(4))[1].tolist() == [0, 1, 4, 7, 8]
    assert setjoin.band_values(*p.shingles(np.arange(4)), 9).shape == (4, 9)
    assert len(paragraphs.Units([b""], 5, 20, 25).at) == len(paragraphs.Units([], 5, 20, 25).at) == 0


def test_blocks_do_not_depend_on_row_order(monkeypatch):
    import pyarrow as pa

    from curvewright.llm import suffixdedup

    monkeypatch.setattr(suffixdedup, "SLAB", 300)
    rnd = random.Random(9)
    rows = [(k, "".join(rnd.choice("abcdef ") for _ in range(rnd.randint(0, 400)))) for k in [None, 5, 5, *range(10, 30)]]
    seen = []
    for _ in range(3):
        rnd.shuffle(rows)
        block = suffixdedup.Block(pa.table({"doc_id": pa.array([k for k, _ in rows], pa.int64()), "text": pa.array([t for _, t in rows])}), 50, 24)
        found = block.regions(np.ones(len(block.anchors), np.uint8), 3)
        seen.append((block.ids, block.anchors.tolist(), block.documents_by_anchor().tolist(), found.first_windows.tolist(), found.least_key.tolist(), [found.bytes_of(block, a, b) for a, b in zip(found.edges, found.edges[1:])]))
        covered = np.zeros(len(block.data), bool)
        for a, b in zip(block.run_at, block.run_end):
            covered[a:b] = True
        want = np.zeros(len(block.data), bool)
        for k, a, n in zip(block.ids, block.starts, block.sizes):
            want[a : max(a, a + n - 49)] = k is not None
        assert (covered == want).all()
    assert seen[0] == seen[1] == seen[2]


def test_no_regions_at_all():
    from curvewright.llm import suffixdedup

    none = np.zeros(0, np.int64)
    assert len(suffixdedup.window_minima(np.zeros(0, np.uint8), none, none, 50, 1 << 20)) == 0


def test_joining_pairs_of_matrices():
    rng = np.random.default_rng(8)
    base = rng.integers(0, 1 << 60, 300)
    lists, sets = [], []
    for i in range(40):
        keep = base[(i % 3) * 100 : (i % 3) * 100 + 100]
        some = np.concatenate([keep[rng.random(100) > rng.choice([0.02, 0.1, 0.2])], rng.integers(0, 1 << 60, rng.integers(0, 20))])
        lists.append(np.unique(some))
        sets.append(set(lists[-1].tolist()))
    pairs = {(i, j) for i in range(40) for j in range(i) if len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j])}

    def parts(links):
        root = list(range(40))
        for _ in range(40):
            for i, j in links:
                root[i] = root[j] = min(root[i], root[j])
        return root

    for slab in (16, 4096):
        found = setjoin.joining(list(range(40)), list(range(40)), lists, 0.8, slab)
        assert {(max(p), min(p)) for p in found} <= pairs and parts(found) == parts(pairs) and len(found) == 40 - len(set(parts(pairs)))
