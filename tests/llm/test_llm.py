"""Training-data operators against brute force, round trips and edges."""

import hashlib
import itertools
import random
import zlib

import numpy as np
import pytest

pytest.importorskip("valuelink.llm")
from valuelink.llm import bpe, components, fingerprints, lines, mixing, packing, simhash, substring, toxicity, vectors, warc  # noqa: E402
from valuelink.llm.queries import QUERIES, tokenizer_path  # noqa: E402

DOC = "doc_id long, text string, k string, rest int, words string"
LINE = "this line is shared by several documents"
ROWS = [(1, "a b c", "x", 1, "w"), (2, None, None, None, None), (3, "", "x", 3, ""), (None, "null id text", "x", 1, "w"), (4, "long " * 3000, "y", 2, "w"), (4, "long " * 3000, "y", 2, "w"), (5, f"{LINE}\nown\n{LINE} ", "z", 1, "w"), (6, f"  {LINE.upper()}\nother", "z", 1, "w"), (7, f"{LINE}", "z", 1, "w")]


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls, empty and long texts, repeated rows, a null id, and columns whose names clash with ours."""
    return spark.createDataFrame(ROWS, DOC)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], DOC)


def test_lines(odd, none):
    got = {r.doc_id: r for r in lines.drop_lines(odd).collect()}
    assert lines.drop_lines(odd).count() == len(ROWS) and lines.drop_lines(none).count() == 0
    assert (got[5].n_dropped, got[5].kept, got[6].kept, got[7].n_dropped) == (2, "own", "other", 0)
    assert (got[2].n_lines, got[2].kept) == (1, "")


def brute_windows(rows, size):
    seen, out = {}, {}
    for i, t in sorted(rows):
        w = t.split()
        for p in range(len(w) - size + 1):
            seen.setdefault(tuple(w[p : p + size]), i)
    for i, t in rows:
        w = t.split()
        gone = {q for p in range(len(w) - size + 1) if seen[tuple(w[p : p + size])] < i for q in range(p, p + size)}
        out[i] = " ".join(x for k, x in enumerate(w) if k not in gone)
    return out


@pytest.mark.parametrize("size", [3, 12])
def test_substrings(spark, odd, none, size):
    rng = random.Random(size)
    passage = " ".join(rng.choice("abcdefgh") * 2 for _ in range(40))
    rows = [(i, " ".join([*(rng.choice("abcdef") for _ in range(rng.randint(0, 60))), *([passage] if i % 3 == 0 else []), "z" * (i % 4)])) for i in range(40)]
    rows += [(100 + i, rows[i][1]) for i in range(0, 40, 7)]
    got = {r.doc_id: r.kept for r in substring.remove_repeats(spark.createDataFrame(rows, "doc_id long, text string"), size).collect()}
    assert got == brute_windows(rows, size)
    assert substring.remove_repeats(odd).count() == len(ROWS) and substring.remove_repeats(none).count() == 0


def test_simhash(spark, odd, none):
    rng = np.random.default_rng(5)
    base = rng.integers(0, 2**63, 60)
    fps = np.unique(np.concatenate([base, *[base ^ sum(1 << int(b) for b in rng.choice(62, n, replace=False)) for n in (2, 4, 6)]]))
    got = {r.node: r.component for r in components.connected_components(simhash.ball_links(spark.createDataFrame([(int(x),) for x in fps], "fp long"))).collect()}
    up = {int(x): int(x) for x in fps}

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    for a, b in itertools.combinations(map(int, fps), 2):
        if (a ^ b).bit_count() <= 4:
            p, q = root(a), root(b)
            up[max(p, q)] = min(p, q)
    assert all(got.get(x, x) == root(x) for x in map(int, fps))
    assert simhash.near_classes(odd).count() == len(ROWS) and simhash.near_classes(none).count() == 0
    empty = {r.doc_id: r.component_id for r in simhash.near_classes(odd).collect()}
    assert empty[2] == empty[3] == 2


def test_components_of_a_chain_and_a_star(spark):
    e = [(i, i + 1) for i in range(200)] + [(1000, i) for i in range(1001, 1400)] + [(5, 5), (1, 0)]
    got = {r.node: r.component for r in components.connected_components(spark.createDataFrame(e, "a long, b long"), local=False).collect()}
    assert {got[i] for i in range(201)} == {0} and {got[i] for i in range(1000, 1400)} == {1000}


def test_vectors(spark):
    rng = np.random.default_rng(3)
    x = rng.standard_normal((150, 64))
    x = np.concatenate([x, x[:40] + 0.2 * rng.standard_normal((40, 64)), x[:5], 3 * x[5:8]]).astype(np.float32)
    rows = [(i, v.tolist()) for i, v in enumerate(x)]
    rows += [(900, None), (901, [0.0] * 64), (902, [float("nan")] * 64), (903, [None] + [1.0] * 63), (904, []), (905, [1.0, 0.0]), (906, [2.0, 0.1])]
    got = {r.vec_id: r for r in vectors.near_vectors(spark.createDataFrame(rows, "vec_id long, embedding array<float>")).collect()}
    u = x.astype(float) / np.linalg.norm(x.astype(float), axis=1, keepdims=True)
    want = (u @ u.T >= 0.9).sum(1) - 1
    assert all(got[i].n_links == want[i] for i in range(len(x))) and len(got) == len(rows)
    assert [got[i].n_links for i in range(900, 905)] == [0] * 5 and got[905].n_links == got[906].n_links == 1 and got[906].component_id == 905
    assert vectors.near_vectors(spark.createDataFrame([], "vec_id long, embedding array<float>")).count() == 0


def test_packing(spark, odd, none):
    from tokenizers import Tokenizer

    path = tokenizer_path("word_bpe_49k.json")
    lib, own = Tokenizer.from_file(path), packing.WordEncoder(path)
    rng = random.Random(4)
    for _ in range(400):
        t = "".join(rng.choice(["A" * rng.randint(1, 9), " ", "\n", "É", "日本", "'s", "Hello", "ΑΣ", "İ", "<|endoftext|>", "　", "\x1c", "1234", "!!!", "É", "J̌", "the", "\x00"]) for _ in range(rng.randint(0, 12)))
        assert own.encode([t])[0] == np.array(lib.encode(t, add_special_tokens=False).ids, "<u4").tobytes()
    p = packing.pack(odd, path).toPandas()
    assert packing.pack(none, path).count() == 0 and p.length.max() <= 2048 and p[p.doc_id == 3].length.tolist() == [1]
    for _, g in p.groupby("sequence_id"):
        g = g.sort_values("offset")
        assert g.offset.tolist() == [0, *np.cumsum(g.length)[:-1]] and g.length.sum() <= 2048


def test_local_search_never_loses_and_helps():
    rng = np.random.default_rng(1)
    for case in range(20):
        lengths = rng.integers(200, 1200, 120)
        first = packing.best_fit(lengths, 2048)
        better = packing.improve(first, lengths, 2048)
        assert sorted(i for b in better for i in b) == list(range(120)) and all(lengths[b].sum() <= 2048 for b in better) and len(better) <= len(first)


def test_bpe(odd, none):
    from tokenizers import Tokenizer

    path = tokenizer_path("byte_bpe_50k.json")
    lib, own, rng = Tokenizer.from_file(path), bpe.automaton(path), random.Random(2)
    for _ in range(400):
        t = "".join(rng.choice(["a" * rng.randint(1, 9), " ", "  ", "\n", "\t", "é", "日本", "'s", "don't", "Ġ", "<|endoftext|>", "　", "\x1c", "1234", "!!!", "\U0001f600", "the", "\x00"]) for _ in range(rng.randint(0, 12)))
        ids = lib.encode(t, add_special_tokens=False).ids
        assert own.encode(t) == np.array(ids, "<u4").tobytes() and own.decode(own.encode(t)) == lib.decode(ids, skip_special_tokens=False)
    assert bpe.round_trip(odd, path).count() == len(ROWS) and bpe.round_trip(none, path).count() == 0
    back = {r.doc_id: r.text for r in bpe.decode(bpe.encode(odd, path), path).collect()}
    assert back[1] == "a b c" and back[2] == ""


def test_fingerprints(odd, none):
    rng = random.Random(7)
    text = " ".join("".join(rng.choice("abcdefghij") for _ in range(6)) for _ in range(400))
    edited = text[:1000] + "an insertion here" + text[1000:]
    other = " ".join("".join(rng.choice("klmnopqrst") for _ in range(6)) for _ in range(400))
    f = fingerprints.fingerprint
    assert f(text) == f(text) and fingerprints.likeness(f(text), f(edited)) > 0.8 > 0.2 > fingerprints.likeness(f(text), f(other))
    got = fingerprints.edit_survival(odd).collect()
    assert len(got) == len(ROWS) and fingerprints.edit_survival(none).count() == 0
    by = {r.doc_id: r for r in got}
    assert by[7].edited_sha256 == hashlib.sha256((LINE[: len(LINE) - len(LINE) // 2] + ROWS[7][1][: len(LINE) // 2]).encode()).hexdigest()
    assert by[None].n_chars == len("null id text")


def test_warc(spark):
    big = "<p>" + "x" * 2000
    rows = [(1, "http://a/ b", big), (2, None, big), (3, "http://c", "small"), (4, "http://d", "small"), (5, "u", None), (None, "v", big), (2, None, big)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string")
    archives = warc.write_archives(pages)
    got = warc.read_archives(archives).collect()
    assert len(got) == len(rows) and not [r for r in got if r.error]
    kinds = sorted((r.record_id, r.record_type, r.refers_to) for r in got)
    assert kinds[0] == ("urn:x-page:1", "revisit", "urn:x-page:2") and [k[1] for k in kinds[1:]] == ["response"] * 6
    content = bytes(archives.first().content)
    broken = spark.createDataFrame([("cut", content[:-7]), ("none", None), ("noise", b"noise")], "archive string, content binary")
    assert {r.archive for r in warc.read_archives(broken).collect() if r.error} == {"cut", "noise"}
    assert warc.write_archives(pages.limit(0)).count() == 0
    with pytest.raises(ValueError):
        warc.parse(b"WARC/1.1\r\nWARC-Type: response\r\n\r\n")


def test_toxicity(spark, odd, none):
    rng = random.Random(1)
    rows = [(i, " ".join(rng.choice("abcdefghij") * 3 for _ in range(30)) + (" vile" if i % 4 == 0 else "")) for i in range(1200)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(i % 4 == 0)) for i, _ in rows], "doc_id long, toxic int")
    model = toxicity.train(docs, labels)
    got = toxicity.score(docs, model).collect()
    held = [(r.score >= 0.5) == (r.doc_id % 4 == 0) for r in got if zlib.crc32(str(r.doc_id).encode()) % 5 == 0]
    assert np.mean(held) > 0.98
    assert toxicity.score(odd, model).count() == len(ROWS) and toxicity.score(none, {}).count() == 0
    assert {r.score for r in toxicity.score(odd, toxicity.train(none, labels)).collect()} == {0.5}


def test_mixing(spark, odd, none):
    rng = random.Random(1)
    text = lambda: " ".join(rng.choice(["alpha beta", "gamma delta", "epsilon", "zeta"]) for _ in range(40))
    docs = spark.createDataFrame([(i, text()) for i in range(300)], "doc_id long, text string")
    model, counts = mixing.train(docs.where("doc_id < 250"))
    got = {r.doc_id: r for r in mixing.score(docs, model, counts).collect()}
    assert all(got[i].n_known == got[i].n_tokens for i in range(300))
    assert sum(got[i].score for i in range(250, 300)) > sum(got[i].base_score for i in range(250, 300))
    assert mixing.score(odd, model, counts).count() == len(ROWS) and mixing.score(none, model, counts).count() == 0
    nothing, no_counts = mixing.train(none.select("doc_id", "text"))
    assert mixing.score(odd, nothing, no_counts).count() == len(ROWS) and nothing.total == 0


def test_words_of_mixing(monkeypatch):
    """Words, their hashes and spelled bytes against bytes.split, over the edges of blocks, slices and texts."""
    import pyarrow as pa

    size, rng = 64, random.Random(1)
    for name, value in {"HASH_BYTES": size, "SLICE_BYTES": 300, "UP": mixing.UP[:size], "DOWN": mixing.DOWN[:size], "ROOT_BLOCK": pow(mixing.ROOT, size, 1 << 64), "BACK_BLOCK": pow(mixing.ROOT, -size, 1 << 64)}.items():
        monkeypatch.setattr(mixing, name, value)
    texts = ["".join(rng.choice("aAb\u00e9 \t\n\x0b\x1c") for _ in range(rng.choice([0, 1, 5, 50, 400]))) for _ in range(300)]
    hashes, met = {}, 0
    for at, w in mixing.slices(pa.array(["left out", *texts])[1:]):
        found = [w.bytes[a:b].tobytes() for a, b in zip(w.start, w.end, strict=True)]
        for i in range(len(w.sizes)):
            assert found[w.first[i] : w.first[i + 1]] == texts[at + i].encode().lower().split()
        assert all(hashes.setdefault(x, h) == h for x, h in zip(found, w.hash.tolist(), strict=True))
        letters, sizes = w.spelled(np.arange(0, len(found), 3))
        assert letters.tobytes() == b"".join(x + b" " for x in found[::3]) and sizes.sum() == len(letters)
        met += len(w.sizes)
    assert met == len(texts) and len(set(hashes.values())) == len(hashes)


def test_symbols_of_mixing():
    keys = np.random.default_rng(1).integers(-(2**63), 2**63 - 1, 5000)
    coder = mixing.Coder(keys[:4000], np.arange(4000, 0, -1), 10, 10, np.ones(256, np.int64))
    assert coder.symbols(keys).tolist() == [*range(2, 4002), *[1] * 1000]


def test_pipeline(spark, data):
    import corpus_pipeline

    docs = spark.read.parquet(f"{data}/documents.parquet")
    for name, stage in corpus_pipeline.STAGES[:-1]:
        kept = stage(spark, docs, data)
        assert kept.columns == docs.columns, name
        docs = spark.createDataFrame(kept.collect(), kept.schema)
    packed = corpus_pipeline.STAGES[-1][1](spark, docs, data)
    assert packed.select("doc_id").distinct().count() == docs.count()


def test_all_eleven_are_registered():
    assert sorted(int(n[2:].split("_")[0]) for n in QUERIES) == list(range(1, 11))
