"""The training-data operators against plain versions, with odd inputs."""

import hashlib
import io
import random
import re
import zlib

import numpy as np
from nearpairs import _tokenizer_assets
import pytest
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from nearpairs.llm import components, decontaminate, encoding, exact_dedup, language, near_dup, packing, pii, repeats, sharding, token_store, url_filter

BYTES, WORDS = _tokenizer_assets.path("byte_bpe_50k.json"), _tokenizer_assets.path("word_bpe_49k.json")
SCHEMA = "doc_id long, text string, lang string, source string, score double"
LONG = "the cat sat on the mat and looked at the rain that fell on the old town by the sea " * 60
ODD = [
    (1, "one two three four five six seven", "en", "a", 0.1), (2, None, "en", None, None), (3, "", None, "b", 0.2), (4, LONG, "en", "a", 0.3),
    (5, "one two three four five six seven", "en", "c", 0.4), (6, LONG + "x", "en", "a", 0.5), (6, LONG + "x", "en", "a", 0.5), (None, "nobody", "de", "a", 0.6),
    (8, "12 34 %%", "de", "a", 0.7), (9, "der hund lief und der ball rollte über die straße", "de", "a", 0.8),
]


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame(ODD, SCHEMA).repartition(3).cache()


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


def jump(key, n):
    key, b, j = (key or 0) & (1 << 64) - 1, -1, 0
    while j < n:
        b = j
        key = (key * 2862933555777941757 + 1) & (1 << 64) - 1
        j = int((b + 1) * (float(1 << 31) / float((key >> 33) + 1)))
    return b


@pytest.mark.parametrize("n", [1, 8, 500])
def test_jump_hash(spark, n):
    rows = spark.range(-60, 60).select("id", sharding.jump_shard("id", n)["b"].alias("b")).collect()
    assert all(r.b == jump(r.id, n) for r in rows)


def test_sharding(odd, none):
    rows = sharding.assign_shards(odd, 8).collect()
    assert len(rows) == len(ODD) and sharding.assign_shards(none, 8).count() == 0
    for r in rows:
        assert (r.shard, r.grown_shard) == (jump(r.doc_id, 8), jump(r.doc_id, 9))
    for k in range(8):
        own = [r for r in rows if r.shard == k]
        assert sorted(r.slot for r in own) == list(range(len(own)))
    sizes = {(r.doc_id, r.size, r.text_crc32) for r in rows}
    assert (2, 1, 0) in sizes and (1, 34, zlib.crc32(ODD[0][1].encode())) in sizes


@pytest.mark.parametrize("keep", ["max", "min"])
def test_exact_dedup(odd, none, keep):
    found = exact_dedup.find_copies(odd, keep, fan_in=2).collect()
    assert len(found) == len(ODD) and exact_dedup.find_copies(none).count() == 0
    groups = {}
    for doc, text, *_ in ODD:
        groups.setdefault(text or "", []).append(doc)
    for r in found:
        own = next(g for t, g in groups.items() if hashlib.sha256(t.encode()).hexdigest() == r.text_sha256)
        ids = [d for d in own if d is not None]
        assert r.group_size == len(own) and r.keep_id == ((max if keep == "max" else min)(ids) if ids else None)
    assert sum(r.kept for r in found) == len(groups)
    left = exact_dedup.drop_copies(odd)
    assert left.count() == len(groups) and left.columns == odd.columns


def test_language_code_lengths_equal_plain_counts():
    g = random.Random(0)
    samples = {k: [bytes(g.choices(a, k=60)) for _ in range(6)] for k, a in (("a", b"abc "), ("b", b"abd "))}
    model = language.train(samples, 2, 10**6, 1)
    counts = {k: {} for k in samples}
    for k, docs in samples.items():
        for d in docs:
            for i in range(len(d)):
                for n in range(min(i, 2) + 1):
                    own = counts[k].setdefault(d[i - n : i], {})
                    own[d[i]] = own.get(d[i], 0) + 1

    def bits(k, t):
        total = 0.0
        for i, c in enumerate(t):
            n = max(n for n in range(min(i, 2) + 1) if any(t[i - n : i] in x for x in counts.values()))
            while n >= 0:
                own = counts[k].get(t[i - n : i])
                if own:
                    size = sum(own.values()) + len(own)
                    if c in own:
                        total -= np.log2(own[c] / size)
                        break
                    total -= np.log2(len(own) / size)
                n -= 1
            else:
                total += 8
        return total

    texts = [b"abcabd zq", b"", b"a", b"dd  cab" * 5]
    assert np.allclose(language.code_lengths(model, texts), [[bits(k, t) for k in "ab"] for t in texts], atol=1e-3)


def test_language(odd, none):
    rows = {r.doc_id: r for r in language.identify(odd, F.lit(True), carry=["source", "text"]).collect()}
    assert rows[2].lang_pred == rows[3].lang_pred == rows[8].lang_pred == "und" and rows[2].score == 0
    assert rows[4].lang_pred == "en" and rows[9].lang_pred == "de" and rows[4].text == LONG
    assert language.identify(none, F.lit(True)).count() == 0
    assert {r.lang_pred for r in language.identify(odd, F.lit(False)).collect()} == {"und"}


def plain_links(rows):
    sets = []
    for _, t, *_ in rows:
        w = (t or "").split()
        sets.append({tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else (t or ""))
    same = lambda a, b: a == b if isinstance(a, str) or isinstance(b, str) else 5 * len(a & b) >= 4 * len(a | b)
    return [sum(same(a, b) for j, b in enumerate(sets) if i != j) for i, a in enumerate(sets)]


def test_near_copies(spark, odd, none, monkeypatch):
    got = sorted((r.doc_id or 0, r.n_links) for r in near_dup.link_documents(odd).collect())
    assert got == sorted((d[0] or 0, n) for d, n in zip(ODD, plain_links(ODD), strict=True))
    assert near_dup.link_documents(none).count() == 0
    g = random.Random(1)
    words = [f"w{i}" for i in range(400)]
    base = g.choices(words, k=120)
    rows = []
    for i in range(60):
        own = list(base)
        for _ in range(i % 4):
            own[g.randrange(120)] = g.choice(words)
        rows.append((i, " ".join(own), "en", "a", 0.0))
    monkeypatch.setattr(near_dup, "BLOCK_TEXTS", 16)  # several blocks
    df = spark.createDataFrame(rows, SCHEMA)
    found = {r.doc_id: (r.class_id, r.n_links) for r in near_dup.link_documents(df).collect()}
    links = plain_links(rows)
    assert [found[i][1] for i in range(60)] == links
    assert all(found[i][0] == (0 if links[i] else i) for i in range(60))
    assert near_dup.drop_near_copies(df).count() == 1 + links.count(0)


def test_near_copies_without_keys_are_not_lost(spark):
    rows = [(None, t, "en", "a", 0.0) for t in ("one two three four five six", "red green blue black white grey", "red green blue black white grey")]
    left = near_dup.drop_near_copies(spark.createDataFrame([*rows, (1, "seven eight", "en", "a", 0.0)], SCHEMA)).collect()
    assert sorted(r.text for r in left) == sorted({r[1] for r in rows} | {"seven eight"})


def test_language_sample_keeps_its_bounds(spark):
    rows = [(i, f"word{i} " * (1 + i % 7), "en" if i % 3 else "de", "a", 0.0) for i in range(300)] + [(900, "long " * 1_000, "de", "a", 0.0)]
    found = language.sample_languages(spark.createDataFrame(rows, SCHEMA), F.lit(True), 40, 1_500, 8)
    whole = {r[1].encode() for r in rows[:-1]}
    assert set(found) == {"en", "de"} and all(t in whole for v in found.values() for t in v)
    assert all(len(v) <= 40 and 1_000 < sum(map(len, v)) <= 1_500 for v in found.values())


def test_language_model_keeps_every_context():
    g = random.Random(5)
    docs = lambda letters, n: [bytes(g.choices(letters, k=500)) for _ in range(n)]
    samples = {"a": docs(b"abcdefghijklmnop", 60), "b": docs(b"bcdefghijklmnopq", 60), "c": docs(b"lmnopqrst", 1)}
    model = language.train(samples)
    counts = {k: {} for k in samples}
    for k, own in samples.items():
        for d in own:
            for i in range(len(d)):
                for n in range(min(i, 4) + 1):
                    after = counts[k].setdefault(d[i - n : i], {})
                    after[d[i]] = after.get(d[i], 0) + 1
    assert len(model.parent) == len(set().union(*counts.values())) > 12_000

    def bits(k, t):
        total = 0.0
        for i, c in enumerate(t):
            n = next(n for n in range(min(i, 4), -1, -1) if any(t[i - n : i] in x for x in counts.values()))
            known = [counts[k][t[i - m : i]] for m in range(n, -1, -1) if t[i - m : i] in counts[k]]
            for after in known:
                size = sum(after.values()) + len(after)
                total -= np.log2(after.get(c, len(after)) / size)
                if c in after:
                    break
            else:
                total += 8
        return total

    texts = [d[:80] for own in samples.values() for d in own[:2]] + docs(b"aclqz \xff", 2)
    assert np.allclose(language.code_lengths(model, texts), [[bits(k, t) for k in "abc"] for t in texts], atol=1e-2)


def test_language_sample_has_every_language(spark):
    rows = [(i, f"word{i}", f"l{i % 70:02}", "a", 0.0) for i in range(140)]
    found = language.sample_languages(spark.createDataFrame(rows, SCHEMA), F.lit(True), 40, 1_500)
    assert len(found) == 70
    assert {r.lang_pred for r in language.identify(spark.createDataFrame(rows, SCHEMA), F.lit(True)).collect()} == set(found)


@pytest.mark.parametrize("path", [BYTES, WORDS])
def test_encoding_equals_the_library(path):
    g, signs = random.Random(2), " \nab'sZé1.,!É9x-"
    texts = ["".join(g.choices(signs, k=g.randint(0, 30))) for _ in range(400)] + ["a  b", " a ", "it's I'll", "tab\there", LONG, "", "Ünder ß ª ×", "<|endoftext|> x"]
    t = Tokenizer.from_file(path)
    t.encode_special_tokens = True
    want = [np.array(e.ids, "<u4").tobytes() for e in t.encode_batch(texts, add_special_tokens=False)]
    assert list(encoding.encoded(texts, path, 500)) == want


@pytest.mark.parametrize("path", [BYTES, WORDS])
def test_encoding_of_odd_strings_and_a_full_table(path, monkeypatch):
    monkeypatch.setattr(encoding, "TABLE_BITS", 8)
    parts = [" ", "\n", "a", "B", "é", "'s", "'", "don't", "12", ".", "!!", "word", " the", " \n", "ß", "\n ", "  ", "\t", "中", "'re'd", "<|endoftext|>"]
    own, library, g = encoding.Encoder(path), Tokenizer.from_file(path), random.Random(3)
    own.chunks.clear(8)
    library.encode_special_tokens = True
    for _ in range(20):
        texts = ["".join(g.choices(parts[: g.choice([10, 14, 21])], k=g.randrange(30))) for _ in range(100)]
        assert own.encode(texts) == [np.array(e.ids, "<u4").tobytes() for e in library.encode_batch(texts, add_special_tokens=False)]


def test_token_store(odd, none):
    t = Tokenizer.from_file(WORDS)
    at = 0
    rows = sorted(token_store.store_and_read(odd, WORDS, 2).collect(), key=lambda r: r.start)
    assert [r.doc_id for r in rows] == sorted((d[0] for d in ODD), key=lambda d: (d is not None, d or 0))
    texts = {}
    for d, text, *_ in ODD:
        texts[d] = text or ""
    for r in rows:
        ids = np.array([*t.encode(texts[r.doc_id], add_special_tokens=False).ids, 2], "<u4")
        assert (r.start, r.n_tokens, r.ids_crc32) == (at, len(ids), zlib.crc32(ids.tobytes()))
        at += len(ids)
    assert token_store.store_and_read(none, WORDS, 2).count() == 0


def test_one_document_of_a_shard():
    w = token_store.ShardWriter(b"some words", 2)
    for d, ids in ((None, [7]), (3, [1, 2, 3]), (9, [])):
        w.add(d, np.array(ids, "<u4").tobytes())
    shard = token_store.Shard(io.BytesIO(w.content()), b"some words")
    assert shard.find(3).tolist() == [1, 2, 3] and shard.find(9).tolist() == [] and shard.find(4) is None
    with pytest.raises(ValueError):
        token_store.Shard(io.BytesIO(w.content()), b"other words")


def test_url_parts_and_rules(spark):
    from nearpairs.llm.queries import URL_RULES

    urls = ["http://A.Example.COM/en/7?x", "https://example.net/de/8#y", "http://net/de/", "no scheme", None, "x://es.org?/es/", "ftp://b.org/es/1", "http://myexample.com/en/7"]
    df = spark.createDataFrame(list(enumerate(urls)), "page_id long, url string")
    rows = {r.page_id: r for r in url_filter.filter_urls(df, URL_RULES).collect()}
    assert (rows[0].host, rows[0].path, rows[0].rule, rows[0].verdict) == ("a.example.com", "/en/7", "example.com/en/7", "allow")
    assert rows[1].rule == "example.net/de/8" and rows[1].verdict == "block" and rows[2].rule == "net/de/"
    assert rows[3].host == rows[4].path == "" and rows[5].path == "" and rows[6].rule == "org/es/" and rows[7].rule == "com/en/"
    assert url_filter.filter_urls(df.limit(0), URL_RULES).count() == 0


def test_url_models_tell_classes_apart(spark):
    good, bad = [f"news.example/{i}/story" for i in range(40)], [f"casino.example/{i}/win" for i in range(40)]
    given = spark.createDataFrame([(x, True) for x in good] + [(x, False) for x in bad], "line string, accepted boolean")
    model = url_filter.fit_ratio(given)
    lines = spark.createDataFrame([(0, "news.example/77/story"), (1, "casino.example/99/win")], "k long, line string")
    score = {r.k: r.score for r in url_filter.score_lines(lines, model, "k").collect()}
    assert score[0] < 0 < score[1]


@pytest.mark.parametrize("broadcast", [65_536, 500])
def test_url_models_keep_rare_windows(spark, monkeypatch, broadcast):
    monkeypatch.setattr(url_filter, "BROADCAST_ROWS", broadcast)
    g = random.Random(4)
    lines = [("site.org/" + "".join(g.choices("abcdefghijklmnopqrstuvwxyz0123456789", k=40)), i % 2 == 0) for i in range(3_000)]
    counts = [[{}, {}] for _ in range(4)]  # by order and class: context, then character
    for line, accepted in lines:
        padded = url_filter.START * 3 + line + url_filter.END
        for i in range(3, len(padded)):
            for k in range(4):
                after = counts[k][accepted].setdefault(padded[i - k : i], {})
                after[padded[i]] = after.get(padded[i], 0) + 1
    assert len({c + x for own in counts[3] for c, after in own.items() for x in after}) > 65_536

    def chance(accepted, context, x):
        below = chance(accepted, context[1:], x) if context else 1 / 256
        after = counts[len(context)][accepted].get(context)
        return (after.get(x, 0) + len(after) * below) / (sum(after.values()) + len(after)) if after else below

    def score(line):
        padded = url_filter.START * 3 + line + url_filter.END
        return sum(np.log(chance(False, padded[i - 3 : i], padded[i]) / chance(True, padded[i - 3 : i], padded[i])) for i in range(3, len(padded))) / (len(line) + 1)

    model = url_filter.fit_ratio(spark.createDataFrame(lines, "line string, accepted boolean"))
    rows = spark.createDataFrame([*enumerate(x for x, _ in lines), (-1, "other/ZZ-é"), (-2, "")], "k long, line string")
    found = {r.k: r.score for r in url_filter.score_lines(rows, model, "k").collect()}
    assert len(found) == 3_002
    for k in range(0, 3_000, 100):
        assert abs(found[k] - score(lines[k][0])) < 1e-4


def edits(p, t):
    row = [0] * (len(t) + 1)
    for i, c in enumerate(p, 1):
        new = [i]
        for j, d in enumerate(t, 1):
            new.append(min(row[j - 1] + (c != d), row[j] + 1, new[-1] + 1))
        row = new
    return min(row)


def test_leaks_equal_plain_alignment():
    g = random.Random(3)
    for _ in range(150):
        item = "".join(g.choices("abcde fgh", k=g.randint(8, 80)))
        near = list(item)
        for _ in range(g.randint(0, int(0.13 * len(item)) + 1)):
            near[g.randrange(len(near))] = g.choice("xyz")
        noise = lambda: "".join(g.choices("abcde fgh", k=g.randint(0, 50)))
        text = noise() + "".join(near) + noise()
        block = decontaminate.Block.build([7], [item], 8, 0.1)
        found = [x for x in decontaminate.scan(block, ["", text, "zz"]) if x[0] == 1]
        best = edits(item, text)
        assert block.budget[0] == len(item) // 10 and bool(found) == (best <= block.budget[0])
        assert not found or min(x[-1] for x in found) == best


def test_leaks_of_short_items():
    g = random.Random(13)
    for m in [*range(1, 36)] * 6:
        item = "".join(g.choices("abcdefgh", k=m))
        near = list(item)
        for _ in range(g.randint(0, m // 10 + 1)):
            near[g.randrange(len(near))] = g.choice("xyz")
        text = "".join(g.choices("abcdefgh", k=g.randint(0, 40))) + "".join(near) + "".join(g.choices("abcdefgh", k=g.randint(0, 40)))
        block = decontaminate.Block.build([7, 8], [item, "q" * 50], 8, 0.1)
        found = [x for x in decontaminate.scan(block, ["no", text, "zz"]) if x[0] == 1]
        assert bool(found) == (edits(item, text) <= m // 10), (item, text)
        assert all(item == text[s:t] for *_, s, t, e in found if e == 0)


def test_leaks(spark, odd, none):
    items = spark.createDataFrame([(0, LONG[10:200]), (1, "of"), (2, None), (3, "")], "item_id long, text string")
    assert {r.doc_id for r in decontaminate.find_leaks(odd, items).collect()} == {4, 6}
    assert decontaminate.find_leaks(none, items).count() == 0 and decontaminate.find_leaks(odd, items.limit(0)).count() == 0
    left = decontaminate.drop_leaks(odd, items, block_chars=10)
    assert {r.doc_id for r in left.collect()} == {1, 2, 3, 5, 8, 9, None} and left.columns == odd.columns


def test_base_spans_equal_the_patterns():
    import re

    patterns = [r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", r"[0-9]([\x20-]?[0-9])+", r"\+[0-9][\x20().0-9-]+[0-9]"]
    g = random.Random(5)
    for _ in range(4000):
        t = "".join(g.choices("0123456789.@+- ()aB", weights=[2] * 10 + [6, 6, 4, 4, 4, 1, 1, 4, 2], k=g.randint(0, 45)))
        want = []
        for k, p in enumerate(patterns):
            for m in re.finditer(p, t):
                d = re.sub("[^0-9]", "", m[0])
                if k == 1 and any(int(x) > 255 for x in m[0].split(".")) or k == 2 and not (16 <= len(d) <= 19 and pii.luhn(d)) or k == 3 and not 8 <= len(d) <= 15:
                    continue
                want.append((k, m.start(), m.end()))
        assert pii.base_spans(t) == want


def test_personal_data(spark, none):
    text = "call +1 (523) 555-1055 or a.b@c.example, later (523) 555-1055 again"
    # In other texts numbers are repeated as a whole: that like tokens have one label is learned from these.
    others = [f"call +1 ({200 + i}) 555-{1000 + i} or mail{i}@c.example" + f", once more +1 ({200 + i}) 555-{1000 + i}" * (i % 2) for i in range(60)]
    rows = [(0, text, "en", "a", 0.0)] + [(i, t, "en", "a", 0.0) for i, t in enumerate(others, 1)] + [(90, None, "en", "a", 0.0), (91, "nothing 12 here 12", "en", "a", 0.0)]
    found = {r.doc_id: r for r in pii.find_personal_data(spark.createDataFrame(rows, SCHEMA), least=0.5).collect()}
    base = "email:26:39,phone:5:22"
    assert found[0].n_phone == 1 and found[0].n_email == 1 and found[0].base_sha256 == hashlib.sha256(base.encode()).hexdigest()
    start = text.rindex("(523)")
    assert found[0].spans == f"{base},phone:{start}:{start + 14}"  # the repeated number lacks its prefix
    assert found[90].spans == found[91].spans == "" and pii.find_personal_data(none).count() == 0


@pytest.mark.parametrize("chain, skip, near", [([(0, 1), (1, 2), (3, 4)], [(1, 3)], 1e-3), ([(0, 1), (1, 2), (2, 3)], [(0, 3)], 0.05)])
def test_marginals_equal_enumeration(chain, skip, near):
    g = np.random.default_rng(8)
    k, n = len(pii.LABELS), 1 + max(max(e) for e in chain + skip)
    f = pii.Field(g.normal(size=k), g.normal(size=(sum(pii.RANGES), k)) / 3, g.normal(size=(k, k)), np.zeros((k, k)))
    half = g.normal(size=(k, k))
    f.skip += (half + half.T) / 2
    shapes = [tuple(int(g.integers(0, m)) for m in pii.RANGES) for _ in range(n)]
    own = [f.bias + sum(f.node[o + x] for o, x in zip(np.cumsum([0, *pii.RANGES[:-1]]), shape)) for shape in shapes]
    total = np.zeros((n, k))
    for labels in np.ndindex(*[k] * n):
        weight = np.exp(sum(own[i][x] for i, x in enumerate(labels)) + sum(f.chain[labels[a], labels[b]] for a, b in chain) + sum(f.skip[labels[a], labels[b]] for a, b in skip))
        total[range(n), labels] += weight
    graph = pii.Graph([0] * n, [(i, i + 1) for i in range(n)], shapes, [0] * n, chain, skip)
    assert np.abs(pii.marginals(graph, f, 200) - total / total.sum(1, keepdims=True)).max() < near


def test_skip_weights_come_from_the_texts():
    texts = [f"at {i}.1.2.3 and {i}.1.2.3 or x{i}@c.example x{i}@c.example, 12 12" for i in range(30)]
    base = [pii.base_spans(t) for t in texts]
    counts = pii.observed(pii.graph(texts, base))
    f = pii.fit(np.array(list(counts)), np.array(list(counts.values()), float))
    assert f.skip[1, 1] > 0.5 and f.skip[2, 2] > 0.5 and f.skip[1, 2] < 0 and np.allclose(f.skip, f.skip.T)
    assert np.abs(f.skip[4]).max() < 0.5  # no phone number in these texts


def test_chunks_of_one_hash_are_told_apart(monkeypatch):
    class Poor(encoding.RunHasher):
        def __call__(self, start, stop):
            return super().__call__(start, stop) % np.uint64(50) << np.uint64(50)

    monkeypatch.setattr(encoding, "RunHasher", Poor)
    g = random.Random(12)
    texts = [" ".join(g.choices(["one", "two", "three", "words", "more", "of", "them", "a1"], k=12)) for _ in range(60)] + [" ".join(f"w{i}" for i in range(80))]
    for path in (BYTES, WORDS):
        own, library = encoding.Encoder(path), Tokenizer.from_file(path)
        assert [b"".join(own.encode([t])) for t in texts] == [np.array(library.encode(t, add_special_tokens=False).ids, "<u4").tobytes() for t in texts]


def test_columns_of_clashing_names_stay(spark):
    names = ["doc_id", "text", "lang", "_id", "_sha", "_t1", "_t2", "_text", "_letters", "_lang_pred", "_score", "label", "node"]
    rows = [(i, t, "en", *range(10)) for i, t in enumerate(["one two three four five six", "one two three four five six", "seven eight nine", None])]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, " + ", ".join(f"`{n}` long" for n in names[3:]))
    import corpus_pipeline

    left = exact_dedup.drop_copies(df)
    assert left.columns == names and left.count() == 3
    left = near_dup.drop_near_copies(df)
    assert left.columns == names and left.count() == 3
    left = corpus_pipeline.keep_known_languages(spark, df, "")
    assert left.columns == names and left.count() == 3
    items = spark.createDataFrame([(1, "seven eight")], "item_id long, text string")
    left = decontaminate.drop_leaks(df, items)
    assert left.columns == names and left.count() == 3 and left.agg(F.sum("node")).first()[0] == 27
    for f in (sharding.assign_shards, exact_dedup.find_copies, near_dup.link_documents, pii.find_personal_data, lambda d: packing.pack(d, BYTES), lambda d: repeats.remove_repeats(d, 64), lambda d: language.identify(d, F.lit(True), carry=["_text", "_letters"]), lambda d: token_store.store_and_read(d, WORDS, 2)):
        assert f(df).count() == 4
    pages = spark.createDataFrame([(1, "http://net/de/x", 1, 2, 3, 4)], "page_id long, url string, host long, line long, _row long, score long")
    assert url_filter.filter_urls(pages, [("allow", "net/de/")]).first()["host"] == "net"


def test_packing(odd, none):
    rows = packing.pack(odd, BYTES, window=64).collect()
    t = Tokenizer.from_file(BYTES)
    ids = {d: np.array([*t.encode(x or "", add_special_tokens=False).ids, 1], "<u4") for d, x, *_ in ODD}
    assert sum(r.length for r in rows) == sum(len(ids[d]) for d, *_ in ODD)
    for r in rows:
        assert zlib.crc32(ids[r.doc_id][r.start : r.start + r.length].tobytes()) == r.ids_crc32 and r.doc_tokens == len(ids[r.doc_id])
    for s in {r.sequence_id for r in rows}:
        own = sorted((r.offset, r.length) for r in rows if r.sequence_id == s)
        assert [o for o, _ in own] == [sum(n for _, n in own[:i]) for i in range(len(own))] and sum(n for _, n in own) <= 64
    assert packing.pack(none, BYTES).count() == 0


def test_plan_uses_up_the_histogram():
    g = np.random.default_rng(6)
    histogram = np.bincount(g.integers(1, 257, 20_000), minlength=257)
    plan = packing.plan_sequences(histogram)
    used = np.zeros_like(histogram)
    for lengths, n in plan:
        assert sum(lengths) <= 256 and n > 0
        np.add.at(used, lengths, n)
    assert (used == histogram).all()
    padding = 1 - (histogram * np.arange(257)).sum() / (256 * sum(n for _, n in plan))
    assert padding < 0.01


def plain_repeats(rows, length):
    texts = [(t or "").encode() for _, t, *_ in rows]
    seen = {}
    for t in texts:
        for i in range(len(t) - length + 1):
            seen[t[i : i + length]] = seen.get(t[i : i + length], 0) + 1
    out = []
    for (d, *_), t in zip(rows, texts, strict=True):
        covered = bytearray(len(t))
        for i in range(len(t) - length + 1):
            if seen[t[i : i + length]] > 1:
                covered[i : i + length] = b"\1" * length
        runs = sum(1 for i in range(len(t)) if covered[i] and (i == 0 or not covered[i - 1]))
        kept = bytes(b for b, c in zip(t, covered, strict=True) if not c)
        out.append((d or 0, len(t), sum(covered), runs, hashlib.sha256(kept).hexdigest()))
    return sorted(out)


@pytest.mark.parametrize("length", [64, 400])
def test_repeats(spark, odd, none, length):
    g = random.Random(7)
    parts = ["".join(g.choices("ab", k=g.randint(50, 500))) for _ in range(10)]
    rows = [(i, "".join(g.choice(parts) + g.choice(["", "x", "é"]) for _ in range(g.randint(0, 7))), "en", "a", 0.0) for i in range(60)] + ODD
    df = spark.createDataFrame(rows, SCHEMA).repartition(3)
    got = sorted((r.doc_id or 0, r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in repeats.remove_repeats(df, length).collect())
    assert got == plain_repeats(rows, length)
    assert repeats.remove_repeats(none, length).count() == 0


@pytest.mark.parametrize("least", [1, 500])
def test_repeats_of_crowded_anchor_runs(spark, monkeypatch, least):
    monkeypatch.setattr(repeats, "LEAST_CROWD", least)
    g = random.Random(14)
    passage = "".join(g.choices("abcdefgh ", k=300))
    own = lambda n: "".join(g.choices("abcdefgh ", k=n))
    rows = [(i, own(g.randint(0, 200)) + passage[g.randint(0, 60) : g.randint(180, 300)] + own(g.randint(0, 90)), "en", "a", 0.0) for i in range(120)]
    df = spark.createDataFrame(rows, SCHEMA).repartition(6)
    got = sorted((r.doc_id, r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in repeats.remove_repeats(df, 100).collect())
    assert got == plain_repeats(rows, 100)


def test_groups_are_whole_and_held_once():
    import pyarrow as pa

    values = np.repeat(np.arange(9), [3, 1, 40, 2, 2, 2, 30, 1, 1])
    batches = [pa.RecordBatch.from_arrays([pa.array(values[i : i + 4])], names=["core"]) for i in range(0, len(values), 4)]
    tables = [t.column(0).to_pylist() for t in repeats._groups(batches, 5)]
    assert sum(tables, []) == values.tolist() and len(tables) > 2
    assert all(not set(a) & set(b) for a, b in zip(tables, tables[1:]))


def test_interleave_merges_sorted_lists():
    g = np.random.default_rng(15)
    pairs = repeats.packed_columns(g.integers(0, 3, (400, 5), dtype=np.uint32) * np.uint32(1_500_000_000))
    core, shard = np.sort(g.integers(0, 6, 400)), g.integers(0, 4, 400)
    lists = np.lexsort((*pairs.T[::-1], shard, core))
    pairs = pairs[lists]
    columns = repeats.unpacked_columns(pairs, 5)
    order, common = repeats.interleave(core, columns)
    rows = [(core[i], *columns[i]) for i in order]
    assert rows == sorted(rows) and rows == sorted(zip(core, *columns.T)) and [(c, *p) for c, p in zip(core, pairs.tolist())] and sorted(zip(core, *pairs.T)) == [(core[i], *pairs[i]) for i in order]
    for i in range(1, 400):
        same = next((k for k in range(5) if rows[i][k + 1] != rows[i - 1][k + 1]), 5) if rows[i][0] == rows[i - 1][0] else -1
        assert common[i] == same


def plain_pipeline(rows, items):
    """Documents that the first four stages keep, by plain loops."""
    kept = [r for r in rows if any(c.isalpha() for c in r["text"] or "")]
    last = {}
    for r in kept:
        if r["text"] not in last or r["doc_id"] > last[r["text"]]["doc_id"]:
            last[r["text"]] = r
    kept = sorted(last.values(), key=lambda r: r["doc_id"])
    sets = []
    for r in kept:
        w = re.findall("[^\\t\\n\\x0b\\f\\r ]+", r["text"])
        sets.append({tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set())
    root = list(range(len(kept)))  # the first of a class has the least doc_id

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in range(len(kept)):
        for j in range(i):
            if sets[i] and 5 * len(sets[i] & sets[j]) >= 4 * len(sets[i] | sets[j]):
                a, b = sorted((find(i), find(j)))
                root[b] = a
    kept = [r for i, r in enumerate(kept) if root[i] == i]
    fold = lambda t: "".join(" " if c.isspace() else c.lower() for c in t)
    return [r for r in kept if not any(edits(fold(i), fold(r["text"])) <= len(i) // 10 for i in items if i and may_hold(fold(i), fold(r["text"])))]


def may_hold(item, text):
    """Cut into as many parts as edits are allowed and one more, an item has a part that occurs as it is."""
    n = len(item) // 10 + 1
    return any(item[len(item) * k // n : len(item) * (k + 1) // n] in text for k in range(n))


def test_pipeline_equals_plain_stages(spark):
    import corpus_pipeline

    sf = "/root/testdata/sf0.001"
    rows = [r.asDict() for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    items = [r.text for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    want = {r["doc_id"]: r["text"] for r in plain_pipeline(rows, items)}
    assert 0 < len(want) < len(rows)
    pieces = {}
    room = {}
    for r in corpus_pipeline.run(spark, sf).collect():
        pieces.setdefault(r.doc_id, []).append((r.start, r.length, r.ids_crc32))
        room.setdefault(r.sequence_id, []).append((r.offset, r.length))
    assert set(pieces) == set(want)
    library = Tokenizer.from_file(BYTES)
    for d, own in pieces.items():
        ids = np.array([*library.encode(want[d], add_special_tokens=False).ids, 1], "<u4")
        assert sum(n for _, n, _ in own) == len(ids)
        assert all(zlib.crc32(ids[a : a + n].tobytes()) == c for a, n, c in own)
    for own in room.values():
        assert sum(n for _, n in own) <= 2048 and sorted(a for a, _ in own) == [sum(n for _, n in sorted(own)[:i]) for i in range(len(own))]


def test_pipeline_stages_keep_columns(spark):
    import corpus_pipeline

    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").limit(40)
    for name, stage in corpus_pipeline.STAGES[:-1]:
        assert stage(spark, docs, "/root/testdata/sf0.001").columns == docs.columns, name


def test_forest_shortens_to_the_recall():
    found = np.zeros(near_dup.STEPS)
    found[-1] = 1e6  # nearly all links are of copies that whole sequences find
    assert near_dup.next_depth(found, 0.8, 16, 8, 0.999) == 8
    found[0] = 1e5
    assert near_dup.next_depth(found, 0.8, 16, 8, 0.9999) < 6
    assert near_dup.next_depth(np.zeros(near_dup.STEPS), 0.8, 16, 8, 0.9999) == 3  # nothing found: one link may be there


def test_prefix_edges_cross_partitions(spark):
    g = random.Random(9)
    tokens = [bytes(g.choices(b"ab", k=8)) for _ in range(300)]
    nodes = spark.createDataFrame([(i, bytearray(t)) for i, t in enumerate(tokens)], "node long, signature binary")
    before = spark.conf.get("spark.sql.adaptive.coalescePartitions.enabled")
    spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")  # many partitions, runs over several
    try:
        tries = near_dup.sorted_tries(nodes, 2, 2)
        for depth in (1, 2):
            edges = near_dup.prefix_edges(tries, depth, 2).collect()
            root = list(range(300))
            for r in edges:
                a, b = r.a, r.b
                while root[a] != a:
                    a = root[a]
                while root[b] != b:
                    b = root[b]
                root[max(a, b)] = min(a, b)
            want = list(range(300))
            for tree in (0, 1):
                groups = {}
                for i, t in enumerate(tokens):
                    groups.setdefault(t[4 * tree : 4 * tree + 2 * depth], []).append(i)
                for own in groups.values():
                    for i in own:
                        a, b = i, own[0]
                        while want[a] != a:
                            a = want[a]
                        while want[b] != b:
                            b = want[b]
                        want[max(a, b)] = min(a, b)

            def top(r, i):
                while r[i] != i:
                    i = r[i]
                return i

            assert [top(root, i) for i in range(300)] == [top(want, i) for i in range(300)]
    finally:
        spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", before)


@pytest.mark.parametrize("shape", ["chain", "star", "mixed"])
def test_components(spark, shape, monkeypatch):
    monkeypatch.setattr(components, "LEAST_HOT", 5)
    g = random.Random(10)
    pairs = {"chain": [(i, i + 1) for i in range(150)], "star": [(500, i) for i in range(100)], "mixed": [(g.randrange(200), g.randrange(200)) for _ in range(120)]}[shape]
    root = {}

    def top(x):
        while root.setdefault(x, x) != x:
            x = root[x]
        return x

    for a, b in pairs:
        a, b = sorted((top(a), top(b)))
        root[b] = a
    lonely = {a for a, b in pairs if a == b} - {x for a, b in pairs if a != b for x in (a, b)}
    got = {r.node: r.root for r in components.connected(spark.createDataFrame(pairs, "a long, b long")).collect()}
    assert got == {x: top(x) for x in root if x not in lonely}


def test_very_long_texts(spark):
    g = random.Random(11)
    words = [f"word{i}" for i in range(3_000)]
    long = " ".join(g.choices(words, k=60_000))
    rows = [(0, long + " mail a.b@c.example end", "en", "a", 0.0), (1, long, "en", "a", 0.0), (2, "short text", "en", "a", 0.0), (2, "short text", "en", "a", 0.0)]
    df = spark.createDataFrame(rows, SCHEMA)
    item = " ".join(long.split()[40_000:40_030])
    assert sorted(r.doc_id for r in decontaminate.find_leaks(df, spark.createDataFrame([(1, item)], "item_id long, text string")).collect()) == [0, 1]
    spans = {r.doc_id: r.spans for r in pii.find_personal_data(df).collect()}
    assert spans[0] == f"email:{len(long) + 6}:{len(long) + 19}" and spans[1] == spans[2] == ""
    pieces = packing.pack(df, BYTES).collect()
    size = len(Tokenizer.from_file(BYTES).encode(long, add_special_tokens=False).ids) + 1
    assert sum(r.length for r in pieces if r.doc_id == 1) == size and len({(r.sequence_id, r.offset) for r in pieces}) == len(pieces)
    url = "http://example.org/" + "x/" * 30_000
    pages = spark.createDataFrame([(1, url), (1, url), (2, "http://org/es/a"), (3, "http://net/de/b")], "page_id long, url string")
    got = url_filter.filter_urls(pages, [("block", "org/es/"), ("allow", "net/de/")]).collect()
    assert len(got) == 4 and len({r.verdict for r in got if r.page_id == 1}) == 1


@pytest.mark.parametrize("few", [0, components.FEW])
def test_components_of_few_edges_need_one_round(spark, few, monkeypatch):
    monkeypatch.setattr(components, "FEW", few)
    rounds, keep = [], components._Rounds.keep
    monkeypatch.setattr(components._Rounds, "keep", lambda self, edges: rounds.append(1) or keep(self, edges))
    g = random.Random(11)
    name = g.sample(range(10_000), 400)
    pairs = [(name[i], name[i + 1]) for i in range(299)] + [(name[300], name[j]) for j in range(301, 400)] + [(name[7], name[7])]
    got = {r.node: r.root for r in components.connected(spark.createDataFrame(pairs, "a long, b long")).collect()}
    assert got == {x: min(part) for part in (name[:300], name[300:]) for x in part}
    assert len(rounds) == 1 if few else len(rounds) > 1
