"""Each operator against brute force or an exact round trip, with nulls, empty and repeated rows, and empty tables."""

from __future__ import annotations

import hashlib
import math
from collections import Counter
from zlib import crc32

import numpy as np
import pytest

from misscurve.llm import bpe, brown, extract, imatch, line_dedup, mixing, quality, simhash, substrings, toxicity

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, row string, score double"


@pytest.fixture(scope="module")
def rows():
    passage = " ".join(f"w{i}" for i in range(60))
    lines = "one a\ntwo b\nthree c\nfour d"
    texts = [passage, "x y " + passage + " z", None, "", "  \t ", "Du bist", passage, lines, "zero\n" + lines + "\n\nend", lines, "a a a a a a a a a a a a", " ".join(f"v{i % 7}" for i in range(300)), "é日本 Ab\n" * 20]
    out = [(i, t, None if i % 5 == 0 else "en", None if i % 4 == 0 else f"s{i % 3}", 0, "clash", 1.0) for i, t in enumerate(texts)]
    return [*out, out[3], out[1], (None, passage, "en", "s1", 0, None, None)]


@pytest.fixture(scope="module")
def docs(spark, rows):
    return spark.createDataFrame(rows, SCHEMA).cache()


def words(text):
    return (text or "").encode().split()


def test_substrings(docs, rows):
    first = {}
    key = lambda i: 2**63 if i is None else i
    for i, text, *_ in rows:
        w = words(text)
        for a in range(len(w) - 49):
            k = tuple(w[a : a + 50])
            first[k] = min(first.get(k, 2**64), key(i))
    want = []
    for i, text, *_ in rows:
        w, gone = words(text), set()
        for a in range(len(w) - 49):
            if first[tuple(w[a : a + 50])] < key(i):
                gone |= set(range(a, a + 50))
        kept = b" ".join(x for j, x in enumerate(w) if j not in gone)
        want.append((i, len(w), len(gone), hashlib.sha256(kept).hexdigest()))
    got = [(r.row.doc_id, r.n_words, r.n_removed, r.kept_sha256) for r in substrings.dedup(docs).collect()]
    assert sorted(got, key=str) == sorted(want, key=str)


def test_difference_cover_has_every_shift():
    for v in (7, 13, 31):
        d = substrings.difference_cover(v)
        assert {(a - b) % v for a in d for b in d} == set(range(v))


def test_line_dedup(docs):
    out = {r.row.doc_id: r for r in line_dedup.dedup(docs).collect()}
    assert (out[8].n_removed, out[8].text) == (4, "zero\n\nend")
    assert (out[9].n_removed, out[9].text) == (4, "")
    assert out[2].text is None and out[7].n_removed == 0 and out[12].n_removed == 19


def test_simhash(docs, rows):
    prints = {(r._k, r._t): r.fp & (2**64 - 1) for r in simhash.fingerprints(docs).collect()}
    assert 0 in prints.values()
    sample = np.array([3, 7, 1 << 40, (1 << 40) + 1, 2**63 + 1], np.uint64)
    parts = simhash.plan(sample, 10**6, 3)
    assert sum(t + 1 for _, t in parts) == 4
    groups = {r._k if hasattr(r, "_k") else r.fp: r.component for r in simhash.near_groups(simhash.fingerprints(docs)).collect()}
    assert min(groups.values()) == 0
    kept = sorted(r.doc_id for r in simhash.stage(docs.sparkSession, docs, "").collect())
    assert 6 not in kept and kept.count(1) <= 1 and 2 in kept and 3 not in kept and 9 not in kept


def test_simhash_links_equal_brute_force(spark):
    r = np.random.default_rng(3)
    base = r.integers(0, 2**63, 60, dtype=np.uint64)
    near = [int(b) ^ (1 << int(k)) ^ (1 << int(j)) for b, k, j in zip(base, r.integers(0, 64, 60), r.integers(0, 64, 60), strict=True)]
    fps = sorted({int(b) for b in base} | set(near))
    want = {(a, b) for a in fps for b in fps if a != b and (a ^ b).bit_count() <= 3}
    df = spark.createDataFrame([(simhash._signed(x),) for x in fps], "fp long")
    got = {(r.a & (2**64 - 1), r.b & (2**64 - 1)) for r in simhash.links(df).collect()}
    assert got | {(b, a) for a, b in got} == want


def test_simhash_stage_finds_pairs_from_the_limit_on(spark):
    """Pairs of 96 five-word shingles each, similarity 0.95 to 0.78: nine of ten at 0.80 to 0.82, all but 2 in 100 above, none below the limit."""
    r = np.random.default_rng(11)
    rows, changed = [], {}
    for k in range(480):
        text = [f"w{x}" for x in r.integers(0, 10**9, 100)]
        c = 2 + k % 11
        changed[2 * k + 1] = c
        rows += [(2 * k, " ".join(text)), (2 * k + 1, " ".join(text[:-c] + [f"x{x}" for x in r.integers(0, 10**9, c)]))]
    kept = {x.doc_id for x in simhash.stage(spark, spark.createDataFrame(rows, "doc_id long, text string"), "").collect()}
    found = lambda cs: [i not in kept for i, c in changed.items() if c in cs]
    assert kept >= set(range(0, 960, 2)) and not any(found({11, 12}))  # 85 / 107 and 84 / 108
    assert np.mean(found({10})) >= 0.9 and np.mean(found(set(range(2, 10)))) >= 0.98  # 86 / 106 = 0.811


def test_simhash_stage_joins_a_dense_group_and_a_chain(spark):
    """Copies with one word changed each are linked through their centre; a chain is one group though its ends are far apart."""
    r = np.random.default_rng(4)
    base = [f"w{x}" for x in r.integers(0, 10**9, 120)]
    rows = [(0, " ".join(base))]
    for k in range(1, 60):
        own = list(base)
        for at in (10 + k % 90, 15 + k % 90):  # ten shingles: 0.84 to the base, less between copies
            own[at] = f"c{k}x{at}"
        rows.append((k, " ".join(own)))
    chain = [f"v{x}" for x in range(100)]
    for k in range(8):
        rows.append((100 + k, " ".join(chain[6 * k :] + [f"n{x}" for x in range(6 * k)])))
    kept = {x.doc_id for x in simhash.stage(spark, spark.createDataFrame(rows, "doc_id long, text string"), "").collect()}
    assert kept == {0, 100}


def test_wide_plan_reaches_its_goal():
    r = np.random.default_rng(2)
    sample = r.integers(0, 2**63, (64, 16), dtype=np.uint64)
    widths = []
    for n in (10, 10**4, 10**6):
        chosen = simhash.wide_plan(sample, n)
        bits = [sum(m.bit_count() for _, m in pairs) for pairs, _ in chosen]
        missed = np.prod([1 - sum(math.comb(b, j) * 0.152**j * 0.848 ** (b - j) for j in range(t + 1)) for b, (_, t) in zip(bits, chosen, strict=True)])
        assert missed <= simhash.MISS * 1.1
        widths.append(bits[0])
    assert widths == sorted(widths) and widths[-1] >= 24


def test_op10_equals_brute_force(spark):
    import xxhash

    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("doc_id", "text").collect()
    bits, parent = {}, {}
    for d in docs:
        w = words("".join(c.lower() if c < "\x80" else c for c in d.text or ""))
        sh = [b" ".join(w[i : i + 3]) for i in range(max(1, len(w) - 2))] if w else []
        hs = [xxhash.xxh64_intdigest(x, 42) for x in sh]
        bits[d.doc_id] = sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs))
        parent[d.doc_id] = d.doc_id

    def root(i):
        while parent[i] != i:
            i = parent[i]
        return i

    ids = sorted(bits)
    for i in ids:
        for j in ids:
            if i < j and (bits[i] ^ bits[j]).bit_count() <= 3 and root(i) != root(j):
                parent[max(root(i), root(j))] = min(root(i), root(j))
    got = {r.doc_id: (r.fingerprint, r.component_id) for r in simhash.op10(spark, "/root/testdata/sf0.001").collect()}
    assert got == {i: (f"{bits[i]:016x}", root(i)) for i in ids}


def test_simhash_stage_keeps_unrelated_groups_of_one_id(spark):
    text = lambda k, end="": " ".join(f"w{k}x{i}" for i in range(100)) + end
    rows = [(None, text(k, end)) for k in range(4) for end in ("", " end")] + [(7, text(8)), (7, text(9)), (7, text(9)), (3, text(10)), (None, text(10, " end"))]
    kept = [(x.doc_id, x.text.split()[0]) for x in simhash.stage(spark, spark.createDataFrame(rows, "doc_id long, text string"), "").collect()]
    assert sorted(kept, key=str) == sorted([(None, f"w{k}x0") for k in range(4)] + [(7, "w8x0"), (7, "w9x0"), (3, "w10x0")], key=str)


def test_bpe_is_exact(docs):
    tiktoken, public = pytest.importorskip("tiktoken"), pytest.importorskip("misscurve._tokenizer_assets")
    path = public.path("byte_bpe_50k.tiktoken")
    own = tiktoken.Encoding("own", pat_str=public.PATTERN, mergeable_ranks={t: i for i, t in enumerate(bpe.read_ranks(path))}, special_tokens={})
    for r in bpe.encode(docs, path, public.PATTERN).collect():
        ids = own.encode_ordinary(r.row.text or "")
        assert list(r.ids) == ids and r.n_tokens == len(ids)
        assert bpe.decode(ids, path) == (r.row.text or "").encode() and r.decoded_sha256 == hashlib.sha256((r.row.text or "").encode()).hexdigest()
        assert r.ids_sha256 == hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest()


def test_bpe_sends_each_text_to_python_once(docs):
    public = pytest.importorskip("misscurve._tokenizer_assets")
    path = public.path("byte_bpe_50k.tiktoken")
    whole, ids_only = bpe.encode(docs, path, public.PATTERN), bpe.encode(docs, path, public.PATTERN, keep=["doc_id"])
    assert ids_only.schema["row"].dataType.names == ["doc_id"] and whole.schema["row"].dataType.names == docs.columns
    assert sorted(map(str, ids_only.select("row.doc_id", "ids").collect())) == sorted(map(str, whole.select("row.doc_id", "ids").collect()))


def test_brown_base_score_and_repeats(docs, rows):
    held = lambda i: i is not None and crc32(str(i).encode()) % 10 == 0
    tokens = lambda t: [*words((t or "").lower()), None]
    count = Counter(w for i, t, *_ in rows if not held(i) for w in [x.lower() if x else x for x in tokens(t)])
    n, v = sum(count.values()), len(count)
    from misscurve.llm import common as C

    train = docs.where(~C.held(docs.doc_id, 10)).select("text")
    counts = C.cut(brown.word_counts(train))
    got = brown.score(docs, counts, brown.fit(train, counts, top=20, classes=4)).collect()
    assert len(got) == len(rows) and {r.train_tokens for r in got} == {n}
    for r in got:
        text = next(t for i, t, *_ in rows if i == r.doc_id)
        w = [x.lower() if x else x for x in tokens("".join(c.lower() if c < "\x80" else c for c in text or ""))]
        assert math.isclose(r.base_score, sum(math.log10((count[x] + 0.1) / (n + 0.1 * (v + 1))) for x in w), rel_tol=1e-9)
        assert r.n_tokens == len(w) and r.n_known == sum(x in count for x in w)


def test_brown_score_equals_brute_force(spark):
    """Classes, transitions, placed words and scores of a small table, all counted again word by word."""
    import random

    from misscurve.llm import common as C

    draw = random.Random(5)
    names = ["ab", "cde", "fg", "hij", "k", "lm", "nop", "q!", "rs", "tuv"]
    rows = [(k, " ".join(draw.choices(names, weights=range(1, 11), k=draw.randint(0, 30)))) for k in range(60)]
    docs = spark.createDataFrame([*rows, (90, None), (91, "unseen word ab")], "doc_id long, text string")
    train = docs.where("doc_id < 60").select("text")
    counts = C.cut(brown.word_counts(train))
    classes, k = 3, 3 + 1 + brown.SHAPES
    before, model = brown.fit(train, counts, top=4, classes=classes, fewest=1 << 60), brown.fit(train, counts, top=4, classes=classes, fewest=2)

    def of(m, w):
        if w is None:
            return classes
        c = brown.tokens(np.frombuffer(w, np.uint8), np.array([0, len(w)]))
        at = np.flatnonzero(m.codes == c.code[0])
        return int(m.cls[at[0]]) if len(at) else classes + 1 + int(c.shape[0])

    tokens = [[None, *words(t), None] for _, t in rows]
    count = Counter(w for t in tokens for w in t[1:])

    def table(m):
        return Counter((of(m, a), of(m, b)) for t in tokens for a, b in zip(t, t[1:], strict=False))

    # a word that was not clustered goes where its neighbours' classes raise the class-bigram likelihood most
    frequent = [w for w, _ in sorted(((w, n) for w, n in count.items() if w), key=lambda x: -x[1])[:4]]
    flog = lambda x: x * math.log(x) if x else 0.0

    def likelihood(cls):
        pairs = Counter((cls(a), cls(b)) for t in tokens for a, b in zip(t, t[1:], strict=False))
        left, right = Counter(), Counter()
        for (a, b), n in pairs.items():
            left[a] += n
            right[b] += n
        return sum(sign * flog(n) for sign, x in ((1, pairs), (-1, left), (-1, right)) for n in x.values())

    for w in {x.encode() for x in names} - set(frequent):
        assert of(before, w) > classes > of(model, w)
        found = [likelihood(lambda x: c if x == w else of(before, x)) for c in range(classes)]  # noqa: B023
        assert found[of(model, w)] >= max(found) - 1e-6
    now = table(model)
    kinds, total = Counter(a for a, _ in now), Counter()
    for (a, _), n in now.items():
        total[a] += n
    mass, size = Counter(), Counter()
    for w, n in count.items():
        mass[of(model, w)] += n
        size[of(model, w)] += 1
    whole = sum(mass[c] + 0.5 for c in range(k))
    step = lambda a, b: math.log10((now[a, b] + (kinds[a] + 1) * (mass[b] + 0.5) / whole) / (total[a] + kinds[a] + 1))
    emit = lambda w: math.log10((count[w] + 0.1) / max(mass[of(model, w)] + 0.1 * (size[of(model, w)] + (of(model, w) > classes)), 0.1))
    for r in brown.score(docs, counts, model).collect():
        text = [None, *words(dict([*rows, (90, ""), (91, "unseen word ab")])[r.doc_id]), None]
        want = sum(step(of(model, a), of(model, b)) + emit(b) for a, b in zip(text, text[1:], strict=False))
        assert math.isclose(r.score, want, rel_tol=1e-9)


def test_mixing_totals(docs):
    out = mixing.mix(docs).collect()
    assert len(out) == docs.count() and all(0 <= r.times <= 3 for r in out)
    for s in {r.source for r in out}:
        own = [r for r in out if r.source == s]
        taken, target = sum(r.times * r.size for r in own), own[0].target
        assert taken <= target + 1e-6 and target - taken <= max(r.size for r in own) * len(own)


def test_quality_counts(docs):
    out = {r.doc_id: r for r in quality.judge(docs).collect()}
    assert out[10].n_repeat_words == 12 and out[10].base_failed and not out[2].kept and out[12].n_dup_lines == 19
    assert out[11].n_repeat_words == 300


def test_quality_fences_follow_the_group(spark):
    """A tenth of repeated words fails in a source whose documents have none, and passes in one where they are usual."""
    import random

    draw = random.Random(3)
    plain = lambda n: " ".join("".join(draw.choices("abcdefghij", k=5)) for _ in range(n))
    some = lambda: plain(80) + " one two three four five " + plain(10) + " one two three four five"
    rows = [(k, "en", "clean", plain(100)) for k in range(60)] + [(k, "en", "lists", some() if k % 2 else plain(100)) for k in range(100, 160)] + [(200, "en", "clean", some()), (201, "en", "lists", some())]
    out = {r.doc_id: r for r in quality.judge(spark.createDataFrame(rows, "doc_id long, lang string, source string, text string")).collect()}
    assert out[200].failed == ["repeats"] and not out[200].base_failed and not out[200].kept
    assert out[201].kept and out[0].kept


def test_imatch_edits(spark, docs, rows):
    unique = [r for r in rows[:13]]
    got = {r.doc_id: r for r in imatch.edit_likeness(spark.createDataFrame(unique, SCHEMA)).collect()}
    order = sorted(range(13), reverse=True)
    for at, i in enumerate(order):
        text, after = unique[i][1] or "", unique[order[(at + 1) % 13]][1] or ""
        k = len(text) // 3
        assert got[i].edited_sha256 == hashlib.sha256((text[: len(text) - k] + after[:k]).encode()).hexdigest() and got[i].n_chars == len(text)
    assert got[0].fingerprint == got[6].fingerprint and imatch.edit_likeness(docs).count() == docs.count()


def test_toxicity_finds_sentences(spark):
    r = np.random.default_rng(5)
    word = lambda: "".join(r.choice(list("abcdefgh"), 4))
    sentence = lambda bad: " ".join([word() for _ in range(6)] + ["vilewort"] * bad) + "."
    texts, labels = [], []
    for k in range(400):
        toxic = k % 4 == 0
        parts = [sentence(False) for _ in range(4)]
        if toxic:
            parts[int(r.integers(4))] = sentence(True)
        texts.append(" ".join(parts))
        labels.append(int(toxic))
    model = toxicity.train(texts[:300], labels[:300])
    df = spark.createDataFrame([*enumerate(texts[300:]), (900, None), (901, "")], "doc_id long, text string")
    out = {x.row.doc_id: x for x in toxicity.score(df, model).collect()}
    assert all((out[i].toxicity.score >= 0.5) == bool(labels[300 + i]) for i in range(100))
    assert out[900].toxicity.score == out[901].toxicity.score == 0
    bad = out[0].toxicity.offending[0]
    assert "vilewort" in texts[300][bad.start_byte : bad.end_byte]


def test_extraction_on_held_out_templates():
    model = extract.train([extract.template_labels(k) for k in range(150)], rounds=50)
    make, hit, total = extract.Features(), 0, 0
    for k in range(9000, 9060):
        page, content = extract.template_page(k)
        got, want = set(extract.main_text(page, *model, make)[0].split("\n")), {" ".join(x.split()) for x in content}
        hit, total = hit + len(got & want), total + len(got | want)
    assert hit / total > 0.95
    assert extract.main_text(None, *model, make)[0] == "" and extract.blocks_of("a &amp; <b>b</b>\n c<script>x")[0].text == "a & b c"


def test_block_features_read_the_whole_text():
    make = extract.Features()
    features = lambda text: set(make.of_block(extract.blocks_of(f"<p>{text}</p>")[0], 0, 1))
    assert extract._id("copyright") in features("word " * 100 + "© someone")
    assert extract._id("digits:3") in features("word " * 40 + "7" * 2000)


def test_deep_pages_need_memory_in_proportion():
    """30,000 unclosed elements, each with text behind a paragraph, and as many that end at once."""
    import tracemalloc

    deep = lambda n: "".join(f"<b class=x{k % 7}><p>word" for k in range(n))
    model = np.zeros(extract.DIMS), np.zeros((2, 2, 2))
    peaks = []
    for n in (2_000, 20_000):
        tracemalloc.start()
        assert extract.main_text(deep(n), *model, extract.Features())[2] == n
        peaks.append(tracemalloc.get_traced_memory()[1])
        tracemalloc.stop()
    assert peaks[1] < 15 * peaks[0]
    assert [b.text for b in extract.blocks_of("<div>" * 30_000 + "a" + "</div>" * 30_000 + "b")] == ["a", "b"]


def test_empty_tables(spark):
    none = spark.createDataFrame([], SCHEMA)
    public = pytest.importorskip("misscurve._tokenizer_assets")
    assert substrings.dedup(none).count() == line_dedup.dedup(none).count() == mixing.mix(none).count() == quality.judge(none).count() == 0
    assert simhash.stage(spark, none, "").count() == imatch.edit_likeness(none).count() == 0
    assert bpe.encode(none, public.path("byte_bpe_50k.tiktoken"), public.PATTERN).count() == 0


def test_toxicity_scores_are_the_noisy_or_of_sentences(spark):
    weights = np.random.default_rng(1).normal(0, 1, toxicity.DIMS).astype(np.float32)
    texts = ["One two. Three four! five", "", "x", "a b c d e f\ng h"]
    got = [r.toxicity.score for r in toxicity.score(spark.createDataFrame([*enumerate(texts)], "doc_id long, text string"), (weights, -1.0)).orderBy("row.doc_id").collect()]
    for text, score in zip(texts, got, strict=True):
        clean = 1.0
        for part in [p for p in text.replace("!", ".").replace("\n", ".").split(".") if p.strip()]:
            import pyarrow as pa

            z = -1.0
            for _, _, data, offsets in toxicity.C.chunks(pa.array([part])):
                z += float(weights[toxicity.featurize(data, offsets)[0]].sum(dtype=np.float64))
            clean *= 1 - 1 / (1 + math.exp(-z))
        assert math.isclose(score, 1 - clean, abs_tol=1e-6)


def test_toxicity_on_held_out_rows(spark):
    sf = "/root/testdata/sf0.01"
    known = {r.doc_id: r.toxic for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    out = [r for r in toxicity.op2(spark, sf).collect() if r.held_out and r.doc_id in known]
    assert np.mean([r.predicted == known[r.doc_id] for r in out]) >= 0.95


def test_model_score_beats_the_base_on_held_out_rows(spark):
    out = [r for r in brown.op5(spark, "/root/testdata/sf0.01").collect() if r.held_out]
    n = sum(r.n_tokens for r in out)
    assert sum(r.score for r in out) / n > sum(r.base_score for r in out) / n + 0.25
    assert all(r.score <= 0 and math.isfinite(r.score) for r in out)


def test_imatch_knows_edited_texts(spark):
    out = imatch.op9(spark, "/root/testdata/sf0.01").collect()
    assert np.mean([r.near_edited > r.near_next for r in out]) >= 0.95


def test_extraction_of_a_foreign_page():
    model = extract.train([extract.template_labels(k) for k in range(150)], rounds=50)
    story = [f"The {w} of the valley rose slowly over the old stone bridge, and the people who lived there spoke of little else for many weeks." for w in ("river", "water", "mist", "smoke")]
    page = "<html><head><title>T</title><script>var x=1</script></head><body><nav><ul><li><a href=a>Home</a><li><a href=b>Shop</a></ul></nav><div class=story>" + "".join(f"<p>{x}</p>" for x in story) + "</div><footer><a href=c>Imprint</a> &copy; 2020 Someone</footer></body></html>"
    text = extract.main_text(page, *model, extract.Features())[0]
    assert all(x in text for x in story) and "Home" not in text and "var x" not in text


def test_pipeline_runs_whole(spark):
    import corpus_pipeline
    from misscurve.llm import common as C

    sf = "/root/testdata/sf0.001"
    docs = C.load(spark, sf, "documents")
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
        out = stage(spark, docs, sf)
        ids = [r.doc_id for r in out.select("doc_id").collect()] if "doc_id" in out.columns else None
        if k < len(corpus_pipeline.STAGES) - 1:
            assert out.columns == docs.columns, name
            assert set(ids) <= {r.doc_id for r in docs.select("doc_id").collect()}
            docs = out.cache()
    assert corpus_pipeline.run(spark, sf).count() == docs.count()


def test_checkpoints_need_a_shared_folder():
    """Outside one process a session without a folder for checkpoints is refused."""
    from types import SimpleNamespace

    from misscurve.llm import common

    made = []

    def context(master, folder=None):
        conf = SimpleNamespace(get=lambda key: folder)
        return SimpleNamespace(sparkContext=SimpleNamespace(master=master, getCheckpointDir=lambda: made[-1] if made else None, setCheckpointDir=made.append, getConf=lambda: conf))

    for master in ("spark://a:7077", "yarn", "local-cluster[2,1,1024]"):
        with pytest.raises(ValueError):
            common.shared_folder(context(master))
    assert common.shared_folder(context("yarn", "/shared")) == "/shared" and made == ["/shared"]


def test_simhash_stage_frees_finished_steps_on_the_driver(spark, monkeypatch):
    freed = []
    monkeypatch.setattr(simhash.C, "release", lambda s: freed.append(s))
    base = [f"w{k}" for k in range(60)]
    rows = [(k, " ".join([*base[:59], f"end{k}"])) for k in range(4)] + [(9, "one other text of a few words")]
    assert {x.doc_id for x in simhash.stage(spark, spark.createDataFrame(rows, "doc_id long, text string"), "").collect()} == {0, 9}
    assert len(freed) >= 3


def test_simhash_stage_returns_free_memory_of_the_driver(spark, monkeypatch):
    runtime, free, give_back = spark.sparkContext._jvm.java.lang.Runtime.getRuntime(), [], simhash.C.give_back

    def measured(session):
        give_back(session)
        free.append(runtime.freeMemory() / runtime.totalMemory())

    monkeypatch.setattr(simhash.C, "give_back", measured)
    base = [f"w{k}" for k in range(60)]
    rows = [(k, " ".join([*base[:59], f"end{k}"])) for k in range(4)] + [(9, "one other text of a few words")]
    assert {x.doc_id for x in simhash.stage(spark, spark.createDataFrame(rows, "doc_id long, text string"), "").collect()} == {0, 9}
    # a heap that a collection has left to itself is 60 to 70 % free
    assert len(free) >= 5 and max(free) < 0.55
