"""Every operator against brute force on a small table with nulls, empty and long texts, ties and repeated rows."""

import hashlib
import random
import re
import tracemalloc
import zlib

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import types as T

from anglestream.llm import bpe_trie, chat_format, image_copies, importance_resampling, kernel, line_dedup, near_dedup, packing, pretokens, quality_rules, substring_dedup, toxicity

WORD = re.compile(r"[^\x20\x09-\x0D]+")
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, doc long, size string"


def table():
    rng = random.Random(4)
    words = [f"w{i}" for i in range(400)] + ["Über", "straße", "日本", "don't"]
    text = lambda n: " ".join(rng.choice(words) for _ in range(n))
    passage, line = text(70), "A Line That repeats Often"
    texts = [None, "", " \t\n ", "one", "one two three", text(3000), passage, passage]
    base = text(120).split()
    for i in range(12):
        near = list(base)
        near[i * 3] = f"x{i}"
        texts.append(" ".join(near))
    for i in range(14):
        texts.append(f"{text(30)}\n{line}\n{passage if i % 3 == 0 else text(25)}\n  {line.upper()} \n{text(10)}")
    texts += [texts[20], "same " * 200, text(40) + " <|endoftext|> it's 12 ''s"]
    rows = [(i, t, "en", "s", len(t or ""), 1, "x") for i, t in enumerate(texts)]
    return [*rows, (None, "no id at all", "en", "s", 1, 1, "x"), rows[9]]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(table(), SCHEMA)


def words(text):
    return WORD.findall(text or "")


def sha(text):
    return hashlib.sha256(text.encode()).hexdigest()


def unique():
    return list({r[0]: r for r in table() if r[0] is not None}.values())


def test_substring(docs):
    seen, want = set(), {}
    for i, text, *_ in unique():
        w = words(text)
        gone = [False] * len(w)
        for k in range(len(w) - 19):
            key = tuple(w[k : k + 20])
            if key in seen:
                gone[k : k + 20] = [True] * 20
            seen.add(key)
        want[i] = (len(w), sum(gone), sha(" ".join(x for x, g in zip(w, gone) if not g)))
    for r in substring_dedup.digests(docs).collect():
        if r.doc_id is not None:
            assert (r.n_words, r.n_removed, r.kept_sha256) == want[r.doc_id]
    left = {r.doc_id: r for r in substring_dedup.remove_repeats(docs).collect()}
    assert left[7].text == "" and left[0].text is None and left[5].size == "x"


def test_lines(docs):
    key = lambda x: x.strip(" \t\n\x0b\f\r").translate({c: c + 32 for c in range(65, 91)})
    first = {}
    for i, text, *_ in unique():
        for x in (text or "").split("\n"):
            if len(key(x)) >= 10:
                first.setdefault(key(x), i)
    want = {}
    for i, text, *_ in unique():
        lines = (text or "").split("\n")
        kept = [x for x in lines if first.get(key(x), i) == i]
        want[i] = (len(lines), len(lines) - len(kept), sha("\n".join(kept)))
    got = [r for r in line_dedup.digests(docs).collect() if r.doc_id is not None]
    # the repeated row counts its lines twice in no case: it loses what its document loses
    assert {r.doc_id: (r.n_lines, r.n_dropped, r.kept_sha256) for r in got} == want
    assert line_dedup.remove_lines(docs).columns == docs.columns


def shingles(text):
    w = words(text.translate({c: c + 32 for c in range(65, 91)}) if text else "")
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())


def test_near_duplicates(docs):
    sets = {i: shingles(text) for i, text, *_ in unique()}
    root = {i: i for i in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a in sets:
        for b in sets:
            if a < b and sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 75 * len(sets[a] | sets[b]):
                x, y = sorted((find(a), find(b)))
                root[y] = x
    got = {r.doc_id: (r.n_shingles, r.component_id, r.kept) for r in near_dedup.result(docs).collect() if r.doc_id is not None}
    assert got == {i: (len(sets[i]), find(i), find(i) == i) for i in sets}
    assert near_dedup.keep_one(docs).columns == docs.columns


def test_bitmaps_never_differ_in_more_bits_than_sets_in_elements():
    rng = np.random.default_rng(5)
    sets = [np.unique(rng.integers(0, 1 << 64, n, dtype=np.uint64)) for n in (0, 1, 40, 400, 5000)]
    sets += [np.unique(np.concatenate([x[len(x) // 5 :], sets[2]])) for x in sets]
    bits = near_dedup.bitmaps(np.concatenate(sets), np.cumsum([0, *map(len, sets)]))
    for x, p in zip(sets, bits, strict=True):
        for y, q in zip(sets, bits, strict=True):
            assert np.bitwise_count((p ^ q).view(np.uint64)).sum() <= len(np.setxor1d(x, y))


def test_sequential_bounds():
    least = near_dedup.least_equal(0.75)
    assert (np.diff(least) >= 0).all() and least[0] < 12 and least[-1] < 0.75 * near_dedup.HASHES


def test_quality_counts(spark, docs):
    labels = spark.createDataFrame([(5, 1, 0), (20, 1, 0), (34, 0, 0)], "doc_id long, quality int, toxic int")
    got = {r.doc_id: r for r in quality_rules.judge(docs, labels).collect()}
    for i, text, *_ in unique():
        w, lines = words(text), (text or "").split("\n")
        runs = [tuple(w[k : k + 8]) for k in range(len(w) - 7)]
        cover = {k + j for k, x in enumerate(runs) if runs.count(x) > 1 for j in range(8)} if len(runs) < 500 else set()
        seen, again = set(), 0
        for x in lines:
            if words(x):
                again += x in seen
                seen.add(x)
        r = got[i]
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines) == (len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in text or ""), again)
        if len(runs) < 500:
            assert r.n_repeat_words == len(cover)
            assert r.base_failed == (len(w) < 20 or 100 * len(cover) > 30 * len(w))
    assert quality_rules.keep_good(docs, labels).columns == docs.columns


def test_quality_counts_of_odd_rows():
    """First lines of any row that repeat; empty rows, breaks at both ends and rows without a break between others."""
    rng = random.Random(8)
    parts = ["a b", "a b", "a", " ", "", "\n", "\n\n", "ü #", "\t", "x\r", "y\x0b z"]
    texts = ["one", "a\na", "b\nc\nb", "", None, "\n", "a\n", "\na\na", "a\na\n", *("".join(rng.choice(parts) + rng.choice(["", "\n", " "]) for _ in range(rng.randint(0, 40))) for _ in range(800))]
    for limit in (1 << 20, 64, 1):
        for chunk in kernel.chunks(pa.array(texts, pa.string()), limit=limit):
            got = quality_rules.base_counts(chunk)
            for i, text in enumerate(texts[chunk.row : chunk.row + chunk.n]):
                w, lines = words(text), [x for x in (text or "").split("\n") if words(x)]
                runs = [tuple(w[k : k + 8]) for k in range(len(w) - 7)]
                cover = {k + j for k, x in enumerate(runs) if runs.count(x) > 1 for j in range(8)}
                want = (len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in text or ""), len(lines) - len(set(lines)), len(cover))
                assert tuple(int(got[x][i]) for x in quality_rules.OUT) == want, text


def test_tokens(docs):
    from anglestream import _tokenizer_assets
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("word_bpe_49k.json")
    coder = Tokenizer.from_file(path)
    coder.no_truncation()
    coder.no_padding()
    want = {}
    for i, text, *_ in unique():
        ids = coder.encode(text or "", add_special_tokens=False).ids
        want[i] = (len(ids), hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest(), sha(coder.decode(ids, skip_special_tokens=False)))
    got = {r.doc_id: (r.n_tokens, r.ids_sha256, r.decoded_sha256) for r in bpe_trie.digests(docs, path).collect() if r.doc_id is not None}
    assert got == want


@pytest.mark.parametrize("text", ["it's 'tis ''s 'll x'", " a  b\n\n c\t", "\x1c a\x85b　c", "Σας ΣΟΣ İ é́ ½ⅷ", "日本語 テスト", "<|endoftext|>", ""])
def test_both_vocabularies(text):
    from anglestream import _tokenizer_assets
    from tokenizers import Tokenizer

    for name, ours in (("word_bpe_49k.json", lambda p: next(bpe_trie.encode_texts([text], p))[0]), ("byte_bpe_50k.json", lambda p: next(packing.token_ids([text], p)))):
        path = _tokenizer_assets.path(name)
        assert ours(path).tolist() == Tokenizer.from_file(path).encode(text, add_special_tokens=False).ids


def test_packing(docs):
    from anglestream import _tokenizer_assets
    from tokenizers import Tokenizer

    coder = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    rows = packing.packed(docs).collect()
    ids = {i: coder.encode(text or "", add_special_tokens=False).ids + [2] for i, text, *_ in unique()}
    for r in rows:
        if r.doc_id is not None:
            part = np.array(ids[r.doc_id][r.start : r.start + r.length], "<u4").tobytes()
            assert zlib.crc32(part) == r.ids_crc32 and (r.length == 1024 or r.piece == 0)
    bins = {}
    for r in rows:
        bins.setdefault(r.sequence_id, []).append((r.offset, r.length))
    total = 0
    for items in bins.values():
        at = 0
        for offset, length in sorted(items):
            assert offset == at
            at += length
        assert at <= 1024
        total += at
    assert len(bins) <= -(-total // 1024) + 1


@pytest.mark.parametrize("seed", range(4))
def test_genetic_beats_its_start(seed):
    """Triplets that fill a bin exactly, where best fit decreasing wastes bins: the generations find fewer."""
    rng = random.Random(seed)
    lengths = []
    for _ in range(40):
        a, b = rng.randint(260, 400), rng.randint(260, 360)
        lengths += [a, b, 1024 - a - b]
    island = packing.Genetic(lengths, 1024, 1)
    first = island.first()
    best = island.evolve([first], 30, 8)
    assert sorted(i for _, b in best for i in b) == list(range(120)) and all(fill == sum(lengths[i] for i in b) <= 1024 for fill, b in best)
    assert packing.least_bins(lengths, 1024) <= len(best) < len(first)


def test_blocks_with_fewer_bins_than_best_fit(spark):
    """The whole operator on several blocks: islands find fewer sequences than best fit decreasing alone."""
    rng = random.Random(7)
    rows = []
    for _ in range(200):
        a, b = rng.randint(260, 400), rng.randint(260, 360)
        rows += [a, b, 1024 - a - b]
    rng.shuffle(rows)
    pieces = spark.createDataFrame([(i, 0, 0, n, 0) for i, n in enumerate(rows)], packing.PIECE)
    found = packing.pack(pieces, 1024, 300).collect()
    alone = packing.Bins(rows, 1024)
    alone.best_fit(range(len(rows)))
    assert len(found) == 600 and len({r.sequence_id for r in found}) < len(alone.bins)


def test_chat(spark):
    rows = [(1, 1, "assistant", "a\\###</turn>\n<media x"), (1, 0, "user", None), (1, 1, None, "tie"), (2, 0, "assistant", ""), (None, 0, "a:b", "x")]
    formatted = chat_format.format_turns(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string"))
    got = {r.conv_id: r for r in chat_format.read_back(formatted).collect()}
    assert got[1].n_turns == 3 and got[1].turns_sha256 == sha("user\n\n" + "\ntie\n" + "assistant\na\\###</turn>\n<media x\n")
    assert got[1].loss_sha256 == sha("a\\###</turn>\n<media x") and got[2].loss_chars == 0 and got[None].turns_sha256 == sha("a:b\nx\n")
    flat = chat_format.flatten([{"type": "text", "text": "see"}, {"type": "image", "width": 56, "height": 29, "ref": "i"}, {"type": "audio", "seconds": 2, "ref": "s"}, {"type": "document", "pages": 3, "ref": "d"}])
    assert flat.text == "see<media image 0 4/><media audio 1 50/><media document 2 1536/>" and flat.attachments == ["i", "s", "d"] and flat.tokens == 1590


def test_typed_content(spark):
    """A table with media; what is malformed has a defined result."""
    texts = [
        '[{"type": "text", "text": "a ### b"}, {"type": "image", "width": "56", "height": 29, "ref": "i"}, [{"type": "audio", "seconds": 2}]]',
        '{"type": "document", "pages": -1, "ref": 7}',
        '{"type": "video", "ref": null}',
        '[{"type": "image", "width": "wide", "height": NaN}, "plain", 5, null, true]',
        "[not json", "5", "", None, "[]", '{"type": "text", "text": null}', '{"type": ["x"], "width": 1e400}',
    ]
    want = [
        ("a \\### b<media image 0 4/><media audio 1 50/>", ["i", ""], 54), ("<media document 0 1/>", ["7"], 1), ("<media unknown 0 1/>", [""], 1),
        ("<media image 0 1/>plain5true", [""], 1), ("[not json", [], 0), ("5", [], 0), ("", [], 0), ("", [], 0), ("", [], 0), ("", [], 0), ("<media unknown 0 1/>", [""], 1),
    ]
    rows = spark.createDataFrame([(1, i, "user", t) for i, t in enumerate(texts)], "conv_id long, turn long, role string, text string")
    got = {r.turn: r for r in chat_format.format_turns(rows, typed=True).collect()}
    for i, (text, refs, tokens) in enumerate(want):
        assert got[i].formatted == f"### user: {text}</turn>\n" and (got[i].attachments, got[i].media_tokens) == (refs, tokens)
    assert chat_format.read_back(chat_format.format_turns(rows, typed=True)).first().n_turns == len(texts)
    none = rows.where("turn < 0")
    assert chat_format.format_turns(none, typed=True).count() == chat_format.read_back(chat_format.format_turns(none)).count() == 0


def test_toxicity(spark):
    rng = random.Random(1)
    clean = [f"kind{i}" for i in "abcdefghij"]
    bad = ["dreadful", "nasties", "horrors"]
    rows = [(i, " ".join(rng.choices(clean, k=30) + (rng.choices(bad, k=3) if i % 4 == 0 else [])), i % 4 == 0) for i in range(300)]
    docs = spark.createDataFrame([(i, t) for i, t, _ in rows] + [(900, None), (901, "")], "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(y)) for i, _, y in rows], "doc_id long, toxic int")
    got = {r.doc_id: r for r in toxicity.scored(docs, toxicity.fit(docs, labels)).collect()}
    assert all(got[i].predicted == int(y) for i, _, y in rows) and got[900].predicted == 0 and 0 <= got[901].score <= 1
    assert all(got[i].held_out == (toxicity.crc_of(i) % 3 == 1) for i, *_ in rows)
    empty = toxicity.scored(docs, toxicity.fit(docs, labels.where("toxic = 0")))
    assert {r.score for r in empty.collect()} == {0.0}


def test_whole_toxicity_score_equals_plain_neighbours(spark):
    """Features, weights, neighbours, votes and curve by plain loops; evidence is the nearest examples."""
    import math as m

    rng = random.Random(3)
    clean, bad = [f"kind{i}" for i in "abcdefghijkl"], ["vex", "dreadful", "nasties"]
    rows = [(i, " ".join(rng.choices(clean, k=20) + (rng.choices(bad, k=2) if i % 3 == 0 else [])), int(i % 3 == 0)) for i in range(240)]
    docs = spark.createDataFrame([(i, t) for i, t, _ in rows], "doc_id long, text string")
    labels = spark.createDataFrame([(i, y) for i, _, y in rows], "doc_id long, toxic int")
    model = toxicity.fit(docs, labels)
    terms = lambda t: [w for w in t.split() if len(w) < 4] + [w[k : k + n] for w in t.split() for n in toxicity.ORDERS for k in range(len(w) - n + 1)]
    known = [(i, t, y) for i, t, y in rows if toxicity.crc_of(i) % 3 != 1]
    pos, neg = sum(y for *_, y in known), sum(1 - y for *_, y in known)
    chosen = []
    for w in sorted({w for _, t, _ in known for w in terms(t)}):
        a, b = sum(y for _, t, y in known if w in terms(t)), sum(1 - y for _, t, y in known if w in terms(t))
        pool = (a + b) / (pos + neg)
        z = (a / pos - b / neg) / m.sqrt(max(pool * (1 - pool), 1e-12) * (1 / pos + 1 / neg))
        if a >= toxicity.SUPPORT and z >= toxicity.ERRORS and a / pos >= toxicity.TIMES * b / neg:
            chosen.append(w)
    assert "vex" in chosen and len(chosen) == len(model.vocabulary.hashes)
    df = {w: sum(w in terms(t) for _, t, _ in rows) for w in chosen}

    def vector(t):
        n = {w: terms(t).count(w) for w in chosen}
        v = {w: (1 + m.log(c)) * (m.log((1 + len(rows)) / (1 + df[w])) + 1) for w, c in n.items() if c}
        norm = m.sqrt(sum(x * x for x in v.values())) or 1.0
        return {w: x / norm for w, x in v.items()}

    held = [(i, y, vector(t)) for i, t, y in known]
    got = {r.doc_id: r for r in toxicity.scored(docs, model).collect()}
    for i, t, _ in rows:
        v = vector(t)
        cosines = sorted(((sum(x * u.get(w, 0.0) for w, x in v.items()), j, y) for j, y, u in held), key=lambda q: -q[0])
        near = [q for q in cosines if q[0] > 1e-12][: toxicity.NEAREST]
        total = sum(c for c, *_ in near)
        # equal cosines may be any of the equal examples; here they are of one label
        vote = sum(c * (2 * y - 1) for c, _, y in near) / (total + 0.5)
        want = 1 / (1 + m.exp(-sum(a * b for a, b in zip(model.curve, (1.0, vote, total / toxicity.NEAREST), strict=True))))
        assert got[i].score == pytest.approx(want, abs=1e-9)
        assert [e.cosine for e in got[i].evidence] == pytest.approx([c for c, *_ in near[: toxicity.EVIDENCE]], abs=1e-9)
        assert all(e.toxic == dict((j, y) for j, y, _ in held)[e.doc_id] for e in got[i].evidence)
    bins = toxicity.calibration(toxicity.scored(docs, model), labels).collect()
    assert sum(b.n for b in bins) == sum(toxicity.crc_of(i) % 3 == 1 for i, *_ in rows)


def test_block_max_is_exact():
    rng = np.random.default_rng(2)
    dense = np.where(rng.random((500, 40)) < 0.15, rng.random((500, 40)), 0)
    dense /= np.maximum(np.linalg.norm(dense, axis=1), 1e-9)[:, None]
    row, feature = np.nonzero(dense)
    index = toxicity.BlockMaxIndex(np.searchsorted(row, np.arange(501)), feature, dense[row, feature], np.zeros(500, int), np.arange(500), 40)
    for q in dense[:50]:
        f = np.flatnonzero(q)
        if len(f):
            _, cosines = index.nearest(f, q[f], 10)
            want = np.sort(dense @ q)[::-1][:10]
            assert np.allclose(cosines, want[want > 0][: len(cosines)])


def ngram_ratio(docs, target):
    """Brute force of the two models of importance_resampling: (log ratio by bucket, n-gram buckets by text)."""
    from anglestream.llm import kernel

    def buckets(text):
        chunk = next(kernel.chunks(importance_resampling.pa.array([text])))
        return [int(b) for _, found in importance_resampling.ngram_buckets(chunk) for b in found]

    raw, trusted = np.ones(quality_rules.BUCKETS), np.ones(quality_rules.BUCKETS)
    for i, text in docs:
        for b in buckets(text or ""):
            raw[b] += 1
            trusted[b] += i in target
    return np.log(trusted / trusted.sum()) - np.log(raw / raw.sum()), buckets


def test_resampling(spark, docs):
    labels = spark.createDataFrame([(5, 1), (20, 1)], "doc_id long, quality int")
    got = importance_resampling.resample(docs, labels, share=0.5).collect()
    keys = sorted((r.key for r in got), reverse=True)
    assert sum(r.selected for r in got) == round(0.5 * len(got))
    assert min(r.key for r in got if r.selected) >= keys[round(0.5 * len(got)) - 1] - 1e-5
    ratio, buckets = ngram_ratio([(r[0], r[1]) for r in table()], {5, 20})
    for i, text, *_ in unique():
        found, r = buckets(text or ""), next(r for r in got if r.doc_id == i)
        assert r.n_grams == len(found)
        assert r.log_weight == (pytest.approx(float(ratio[found].sum()), abs=1e-6) if found else -np.inf)


def test_resampling_cuts_repeated_rows_exactly(spark):
    rows = [(1, "a b c d"), (1, "a b c d"), (1, "a b c d"), (2, "a b c d"), (2, "a b c d"), (2, "a b c d"), (3, None), (3, ""), (None, None)]
    labels = spark.createDataFrame([(1, 1)], "doc_id long, quality int")
    found = importance_resampling.resample(spark.createDataFrame(rows, "doc_id long, text string"), labels, share=0.0).drop("selected")
    keyed = found.withColumn("tie", found.doc_id)
    for k in range(len(rows) + 2):
        got = importance_resampling.top_k(keyed.fillna(9, ["tie"]), k).collect()
        taken = [r for r in got if r.selected]
        assert len(got) == len(rows) and len(taken) == min(k, len(rows))
        assert min((r.key for r in taken), default=0) >= max((r.key for r in got if not r.selected), default=-np.inf)


def quality_score(chunk_texts, ratio):
    from anglestream.llm import kernel

    out = []
    for text in chunk_texts:
        data, total, n = (text or "").encode(), 0, 0
        for order in quality_rules.ORDERS:
            for k in range(len(data) - order + 1):
                code = int.from_bytes(data[k : k + order], "big") ^ (order << 56)
                total += int(ratio[int(kernel.mix(np.array([code], np.uint64))[0]) >> 48])
                n += 1
        out.append(total / max(n, 1) / quality_rules.UNIT)
    return out


def test_quality_memory_of_a_worker():
    """A large batch is judged in pieces of bounded memory, with the same verdicts as in one piece."""
    rng = random.Random(3)
    texts = [" ".join(rng.choice(("alpha", "beta", "gamma\n", "#", "ü")) for _ in range(rng.randint(0, 900))) for _ in range(1200)]
    batch = pa.RecordBatch.from_arrays([pa.array(texts)], ["text"])
    ratio = np.arange(quality_rules.BUCKETS, dtype=np.int64)
    verdicts = lambda chunks: [list(r) for c in chunks for r in zip(*(x.to_pylist() for x in quality_rules._verdicts(c, ratio, 0.0)), strict=True)]
    whole = verdicts(kernel.chunks(batch.column("text"), limit=1 << 30))
    tracemalloc.start()
    got = verdicts(quality_rules.chunks(batch))
    most = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert got == whole
    assert most < 48 << 20


def test_quality_scores_and_verdicts(spark, docs):
    """Scores by plain loops, the same alone as in the table; kept follows from score, threshold and the base rule."""
    labels = spark.createDataFrame([(i, int(i % 3 > 0), 0) for i in range(37)], "doc_id long, quality int, toxic int")
    ratio, threshold = quality_rules.fit(docs, labels)
    got = {r.doc_id: r for r in quality_rules.judge(docs, labels).collect()}
    some = [r for r in unique() if len(r[1] or "") < 1500]
    for (i, *_), score in zip(some, quality_score([r[1] for r in some], ratio), strict=True):
        assert got[i].score == score
        assert got[i].kept == (not got[i].base_failed and score >= threshold)
    from anglestream.llm import kernel

    for i, text, *_ in unique():
        chunk = next(kernel.chunks(importance_resampling.pa.array([text or ""])))
        assert quality_rules.means(*quality_rules.ratio_sums(chunk, ratio)).tolist() == [got[i].score]
    long = next(r for r in unique() if len(words(r[1])) == 3000)
    runs = [tuple(words(long[1])[k : k + 8]) for k in range(2993)]
    seen = {x for x in runs if runs.count(x) > 1} if len(set(runs)) < len(runs) else set()
    assert got[long[0]].n_repeat_words == len({k + j for k, x in enumerate(runs) if x in seen for j in range(8)})


def test_quality_model_and_threshold_take_all_labels(spark):
    """More labelled documents than any bound on a sample: counts and cut equal those of plain loops over all of them."""
    n = 90_000
    rng = random.Random(12)
    rows = [(i, "".join(rng.choice("abc" if i % 2 else "bcd") for _ in range(5 + i % 4))) for i in range(n)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(4)
    labels = spark.createDataFrame([(i, i % 2, 0) for i in range(n)], "doc_id long, quality int, toxic int")
    ratio, threshold = quality_rules.fit(docs, labels)
    chunks = list(kernel.chunks(pa.array([t for _, t in rows])))
    ids = np.arange(n)
    model = (ids % 2 == 1) & ~quality_rules.left_out(ids)
    raw, trusted = np.ones(quality_rules.BUCKETS), np.ones(quality_rules.BUCKETS)
    for chunk in chunks:
        use = np.repeat(model[chunk.row : chunk.row + chunk.n], np.diff(chunk.offsets))
        for at, bucket in quality_rules.hashed(chunk):
            np.add.at(raw, bucket, 1)
            np.add.at(trusted, bucket[use[at]], 1)
    assert (ratio == np.rint((np.log(trusted / trusted.sum()) - np.log(raw / raw.sum())) * quality_rules.UNIT)).all()
    score = np.concatenate([quality_rules.means(*quality_rules.ratio_sums(c, ratio)) for c in chunks])
    used = (ids % 2 == 0) | quality_rules.left_out(ids)
    score, bad = score[used], (ids % 2 == 0)[used]
    best, cut = 0, -np.inf
    for at in np.unique(score):
        lost, caught = int((score[~bad] <= at).sum()), int((score[bad] <= at).sum())
        gain = caught * int((~bad).sum()) - lost * int(bad.sum())
        if lost <= quality_rules.MAX_LOSS * (~bad).sum() and gain > best:
            best, cut = gain, (at + min(score[score > at], default=at)) / 2
    assert threshold == cut and best > 0


def test_images(spark):
    rng = np.random.default_rng(5)
    base = [image_copies.drawn(rng.normal(0, 0.2, 64)) for _ in range(6)]
    images = [*base, base[0], base[1][4:60, 4:62], np.clip(base[2] * 0.6 + 30, 0, 255).astype(np.uint8)]
    rows = [(i, x.tobytes(), x.shape[1], x.shape[0]) for i, x in enumerate(images)] + [(20, None, 5, 5), (21, b"ab", 9, 9)]
    got = {r.image_id: r.class_id for r in image_copies.copies(spark.createDataFrame(rows, "image_id long, pixels binary, width int, height int")).collect()}
    assert got == {0: 0, 1: 1, 2: 2, 3: 3, 4: 4, 5: 5, 6: 0, 7: 1, 8: 2, 20: 20, 21: 21}


def cell_pairs(rows):
    out = set()
    for r in rows:
        pairs = list(zip(np.cumsum(image_copies.unpacked(r.a)).tolist(), image_copies.unpacked(r.b).tolist(), strict=True))
        assert len(set(pairs)) == len(pairs) and not out & set(pairs)
        out |= set(pairs)
    return out


def test_image_pairs_meet_in_shared_keys(spark):
    """Members of a key that are in different components meet once, in one block or two; a key within one component is left out."""
    runs = spark.createDataFrame([(part, image) for part in (5, 6) for image in (1, 2, 3, 4)] + [(9, 1), (9, 2)], "run long, id long")
    linked = lambda pairs: spark.createDataFrame(pairs, "src long, dst long")
    across = lambda rows, pairs: set().union(*(cell_pairs([r]) for r in image_copies._across(rows, linked(pairs), 4).collect()), set())
    assert across(runs, []) == {(a, b) for a in range(1, 5) for b in range(a + 1, 5)}
    assert across(runs, [(2, 1)]) == {(1, 3), (1, 4), (2, 3), (2, 4), (3, 4)}
    assert across(runs, [(2, 1), (3, 1), (4, 1)]) == set()
    n = image_copies.BLOCK * 2 + 3
    crowd = spark.range(n).selectExpr("7L as run", "id")
    assert len(cell_pairs(image_copies._across(crowd, linked([]), 4).collect())) == n * (n - 1) // 2


def test_dealt_keys_give_their_pairs():
    rng = np.random.default_rng(8)
    images = [image_copies.drawn(rng.normal(0, 0.2, 64)) for _ in range(12)]
    images += [x[4:60, 4:62] for x in images[:5]] + images[:2] + [images[0][2:62, 2:62]]
    corners = [image_copies._descriptors(*image_copies.describe(x)) for x in images]
    keys = [set(image_copies.pair_keys(*image_copies._corners(c)).tolist()) for c in corners]
    batch = image_copies.pa.RecordBatch.from_arrays([image_copies.pa.array(range(len(images))), image_copies.pa.array(corners, image_copies.pa.binary())], ["id", "corners"])
    dealt = [b for b in image_copies._dealt(3)(iter([batch]))]
    met = [b for b in image_copies._meet(4)(iter(sorted(dealt, key=lambda b: b.column("part")[0].as_py())))]
    pairs, members = set(), {}
    for b in met:
        for cell, x, y, run, image in zip(*(b.column(k).to_pylist() for k in range(5)), strict=True):
            if cell is not None:
                pairs |= set(zip(np.cumsum(image_copies.unpacked(x)).tolist(), image_copies.unpacked(y).tolist(), strict=True))
            else:
                members.setdefault(run, []).append(image)
    holders = {}
    for i, ks in enumerate(keys):
        for k in ks:
            holders.setdefault(k, []).append(i)
    want = set()
    for h in holders.values():
        want |= {(h[0], x) for x in h[1:]} | {(x, y) for x, y in zip(h[:-1], h[1:], strict=True)}
    assert pairs == want
    assert sorted(map(tuple, members.values())) == sorted(tuple(h) for h in holders.values() if len(h) > 3)


def test_image_classes_equal_those_of_all_pairs(spark):
    """The whole operator against every pair of 150 images compared, with crops, turns and darkened copies among unrelated images."""
    rng = np.random.default_rng(21)
    images = [image_copies.drawn(rng.normal(0, 0.2, 64)) for _ in range(110)]
    images += [x[4:60, 4:62] for x in images[:12]] + [x[3:58, 6:64] for x in images[6:18]] + [np.rot90(x).copy() for x in images[20:28]]
    images += [np.clip(x * 0.6 + 30, 0, 255).astype(np.uint8) for x in images[30:38]]
    order = rng.permutation(len(images))
    rows = [(int(i), images[i].tobytes(), images[i].shape[1], images[i].shape[0]) for i in order]
    got = {r.image_id: r.class_id for r in image_copies.copies(spark.createDataFrame(rows, "image_id long, pixels binary, width int, height int")).collect()}
    described = [image_copies._corners(image_copies._descriptors(*image_copies.describe(x))) for x in images]
    one, other = np.triu_indices(len(images), 1)
    agreed = image_copies.agreeing([p for p, _ in described], [b for _, b in described], one, other) >= image_copies.INLIERS
    root = list(range(len(images)))
    for a, b in zip(one[agreed].tolist(), other[agreed].tolist(), strict=True):
        ra, rb = root[a], root[b]
        root = [min(ra, rb) if r in (ra, rb) else r for r in root]
    assert got == dict(enumerate(root)) and len(set(root)) <= 112


def test_agreement_of_many_pairs_equals_each():
    rng = np.random.default_rng(11)
    images = [image_copies.drawn(rng.normal(0, 0.2, 64)) for _ in range(8)]
    images += [x[3:61, 2:60] for x in images[:4]] + [np.zeros((64, 64), np.uint8)]
    described = [image_copies.describe(x) for x in images]
    one, other = np.triu_indices(len(images), 1)
    got = image_copies.agreeing([p for p, _ in described], [b for _, b in described], one, other)
    assert got.tolist() == [image_copies.consensus(described[i], described[j]) for i, j in zip(one, other, strict=True)]
    assert (got >= image_copies.INLIERS).sum() == 4


def test_crops_half_sizes_and_overlays_of_larger_images():
    def texture(seed):
        return np.clip(128 + 60 * image_copies._resized(np.random.default_rng(seed).normal(0, 1, (32, 32)), 8.0), 0, 255).astype(np.uint8)

    originals = [image_copies.describe(texture(s)) for s in range(4)]
    for s in range(4):
        image = texture(s)
        over = image.copy()
        over[90:150, 100:170] = np.where(np.add.outer(np.arange(60) // 10, np.arange(70) // 10) % 2, 255, 0)
        half = image.reshape(128, 2, 128, 2).mean((1, 3)).round().astype(np.uint8)
        for edited in (image[30:211, 40:221], image[60:188, 50:178], half, over):
            found = image_copies.describe(edited)
            assert [image_copies.consensus(o, found) >= image_copies.INLIERS for o in originals] == [k == s for k in range(4)]


def test_empty_tables(spark):
    none = spark.createDataFrame([], T._parse_datatype_string(SCHEMA))
    labels = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    from anglestream import _tokenizer_assets

    vocabulary = _tokenizer_assets.path("word_bpe_49k.json")
    images = spark.createDataFrame([], "image_id long, pixels binary, width int, height int")
    assert image_copies.copies(images).count() == 0
    repeated = spark.createDataFrame([(1, b"abcd", 2, 2), (1, b"abcd", 2, 2), (None, b"abcd", 2, 2), (2, b"abcd", 2, 2), (3, b"", 0, 0), (4, None, None, None)], images.schema)
    assert {r.image_id: (r.class_id, r.n_links) for r in image_copies.copies(repeated).collect()} == {1: (1, 1), 2: (1, 1), 3: (3, 0), 4: (4, 0)}
    for found in (substring_dedup.digests(none), line_dedup.digests(none), near_dedup.result(none), quality_rules.judge(none, labels), packing.packed(none), bpe_trie.digests(none, vocabulary), importance_resampling.resample(none, labels), toxicity.scored(none, toxicity.fit(none, labels))):
        assert found.count() == 0


def test_cut_of_many_texts_equals_each():
    texts = ["a b", "'s", " x", "", "1 2'"]
    for spaces in (True, False):
        cut = pretokens.Cut(texts, spaces)
        at = np.cumsum([0] + [len(t) for t in texts])
        for i, t in enumerate(texts):
            alone = pretokens.Cut([t], spaces)
            lo, hi = cut.first[i], cut.first[i + 1]
            assert (cut.starts[lo:hi] - at[i]).tolist() == alone.starts.tolist() and (cut.ends[lo:hi] - at[i]).tolist() == alone.ends.tolist()
