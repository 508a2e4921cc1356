"""The methods inside the operators against plain versions of them, written apart."""

import random
import re
import zlib
from collections import defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from starfit.llm import chat_format, decontaminate, language_id, packing, quality_model, quality_rules, regex_trigrams, secrets, tokens

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
public = pytest.importorskip("starfit._tokenizer_assets")


# --- derived trigram queries ---
def admits(query, text):
    b = text.encode().lower()
    have = {regex_trigrams.code(b[i : i + 3]) for i in range(len(b) - 2)}
    return any(x <= have for x in query)


def grown(rng, depth):
    """A random regular expression; repetitions are not nested, so that matching stays quick."""
    k = rng.random()
    if depth == 0 or k < 0.35:
        return rng.choice(["a", "b", "ab", "abc", "[ab]", "[a-c]", "[^a]", ".", "B", "é", "abab", "cab"])
    if k < 0.6:
        return grown(rng, depth - 1) + grown(rng, depth - 1)
    if k < 0.75:
        return "(?:" + grown(rng, depth - 1) + "|" + grown(rng, depth - 1) + ")"
    if k < 0.92:
        return "(?:" + grown(rng, 0) + grown(rng, 0) + ")" + rng.choice(["*", "+", "?", "{2}", "{1,3}", "{2,}", "*?", "+?"])
    return rng.choice(["^", "$", r"\b", "(?=a)", "(?!b)"]) + grown(rng, depth - 1)


def test_derived_queries_admit_every_match():
    rng = random.Random(0)
    hits = strong = 0
    for _ in range(1500):
        regex, flags = grown(rng, 3), re.ASCII | (re.IGNORECASE if rng.random() < 0.4 else 0)
        matcher, query = re.compile(regex, flags), regex_trigrams.derive(regex, flags)
        strong += all(query)
        for _ in range(12):
            text = "".join(rng.choice("abcABé") for _ in range(rng.randint(0, 10)))
            if matcher.search(text):
                hits += 1
                assert admits(query, text), (regex, text)
    assert hits > 3000 and strong > 100


def test_queries_of_the_rules():
    by = {r.kind: r.trigrams() for r in secrets.RULES}
    assert by["hex"] == [set()]  # no mandatory trigram: every text is scanned
    assert all(all(q) for k, q in by.items() if k != "hex")
    words = lambda s: {regex_trigrams.code(s[i : i + 3]) for i in range(len(s) - 2)}
    assert by["access"] == [words(b"akia")]
    assert sorted(map(sorted, by["assign"])) == sorted(sorted(words(w)) for w in (b"password", b"passwd", b"secret", b"token", b"apikey", b"api_key"))
    # an edited expression brings its own query along
    assert secrets.Rule("x", r"(?:foo|barn).+").trigrams() == sorted([words(b"foo"), words(b"barn")], key=sorted)


# --- shift tables ---
def test_shifts_skip_and_lose_nothing():
    rng = random.Random(4)
    words = [f"w{k}" for k in range(30)]
    items = [" ".join(rng.choice(words) for _ in range(rng.randint(1, 25))) for _ in range(40)]
    patterns = decontaminate.Patterns([str(k) for k in range(40)], [t.encode() for t in items], 10)
    texts = [" ".join(rng.choice(words) for _ in range(rng.randint(0, 400))) for _ in range(20)]
    texts += ["x " * 300 + items[0] + " y" * 200, " . ".join(items[3].split()), "z" * 5]
    raw = np.frombuffer("".join(texts).encode(), np.uint8)
    off = np.cumsum([0, *(len(t.encode()) for t in texts)])
    first, hit, found = patterns.search(raw, off)
    for i, t in enumerate(texts):
        w = t.replace(".", " ").split()
        own, names = set(), set()
        for k, item in enumerate(items):
            x = item.split()
            for j in range(max(1, len(x) - 9)):
                p = x[j : j + 10]
                for a in range(len(w) - len(p) + 1):
                    if w[a : a + len(p)] == p:
                        own |= set(range(a, a + len(p)))
                        names.add(str(k))
        assert set(np.flatnonzero(hit[first[i] : first[i + 1]]).tolist()) == own and found.get(i, set()) == names
    # a text of other words is passed in strides of the longest shift
    group = max(patterns.groups, key=lambda g: g.length)
    looked = []
    plain = group.blocks
    group.blocks = lambda h, at: looked.append(len(at)) or plain(h, at)
    other = np.random.default_rng(1).integers(1, 2**63, 128, dtype=np.uint64)
    group.candidates(other, np.array([0, 128]))
    assert group.length == 10 and sum(looked) < 128 / 3


# --- follow the regularised leader ---
def test_leader_against_a_plain_version(spark):
    """The whole learner over dictionaries of n-grams (counts over the root of the tokens), coordinate by coordinate."""
    rng = random.Random(9)
    docs = [(k, " ".join(rng.choice(["good", "bad", "x,", "fine", "fine", "spam!!"][k % 3 :]) for _ in range(rng.randint(0, 9))), "en", "s", 0) for k in range(60)]
    labels = [(k, int(k % 3 == 0), 0) for k in range(60)]
    df, marks = spark.createDataFrame(docs, SCHEMA), spark.createDataFrame(labels, "doc_id long, quality int, toxic int")
    w = quality_model.learn(df, marks, passes=2)
    got = {r["doc_id"]: r["score"] for r in quality_model.score(df, w).collect()}
    order = {r["doc_id"]: r["o"] for r in df.select("doc_id", F.xxhash64("doc_id").alias("o")).collect()}

    def grams(t):
        tok = re.findall(r"[0-9A-Za-z\x80-\U0010ffff]+|[^0-9A-Za-z\x80-\U0010ffff\s]+", t)
        f = defaultdict(float)
        for g in [(x,) for x in tok] + [("again",) * 2 if a == b else (a, b) for a, b in zip(tok, tok[1:])]:
            f[g] += 1
        return {g: c / max(1, len(tok)) ** 0.5 for g, c in f.items()} | {None: 1.0}

    z, n = defaultdict(float), defaultdict(float)
    alpha, beta, l1, l2 = 0.3, 1.0, 0.01, 0.1
    weight = lambda g: 0.0 if abs(z[g]) <= l1 else -(z[g] - np.sign(z[g]) * l1) / ((beta + n[g] ** 0.5) / alpha + l2)
    train = sorted((order[k], k) for k, _, _ in labels if zlib.crc32(str(k).encode()) % 5)
    for _ in range(2):
        for _, k in train:
            f = grams(docs[k][1])
            ws = {g: weight(g) for g in f}
            p = 1 / (1 + np.exp(-sum(ws[g] * x for g, x in f.items())))
            for g, x in f.items():
                d = (p - labels[k][1]) * x
                z[g] += d - ((n[g] + d * d) ** 0.5 - n[g] ** 0.5) / alpha * ws[g]
                n[g] += d * d
    for k, t, *_ in docs:
        want = 1 / (1 + np.exp(-sum(weight(g) * x for g, x in grams(t).items())))
        assert abs(got[k] - want) < 1e-4, (t, got[k], want)


def test_bounds_that_bite(spark):
    """A bound takes the ids of the least hashes, whatever the order and number of rows; a column `score` stays the user's."""
    docs = [(k, f"text {k} " + "word " * (k % 7), "en" if k % 2 else "fr", "s", 0) for k in range(80)]
    df = spark.createDataFrame(docs, SCHEMA)
    marks = spark.createDataFrame([(k, k % 2, 0) for k in range(80)], "doc_id long, quality int, toxic int")
    a = quality_model.learn(df, marks, bound=10)
    np.testing.assert_array_equal(a, quality_model.learn(df.union(df).union(df).repartition(5), marks.union(marks), bound=10))
    assert np.count_nonzero(a) < np.count_nonzero(quality_model.learn(df, marks))
    x, y = language_id.learn(df, bound=6, steps=2), language_id.learn(df.union(df).union(df).repartition(5), bound=6, steps=2)
    np.testing.assert_array_equal(x.out["w"], y.out["w"])
    own = df.withColumn("score", F.lit("mine"))
    kept = quality_model.keep_good(own, marks)
    assert kept.schema == own.schema and {r["score"] for r in kept.collect()} <= {"mine"}


# --- the recurrent network over whole texts ---
def test_lanes_against_a_pass_over_whole_texts(spark):
    big = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    net = language_id.learn(big, bound=300, steps=120)

    def whole(text):
        x = np.frombuffer(text, np.uint8)[:, None]
        both = np.concatenate([net.sides[0].forward(x), net.sides[1].forward(x[::-1])[::-1]], axis=2)
        logits = both[:, 0] @ net.out["w"] + net.out["b"]
        p = np.exp(logits - logits.max(axis=1, keepdims=True))
        return (p / p.sum(axis=1, keepdims=True)).mean(axis=0)

    texts = [r["text"].encode() for r in big.orderBy("doc_id").limit(60).collect()] + [b"a", b"short", b"x" * 65]
    for t in texts:
        got = net.documents(np.frombuffer(t, np.uint8), np.array([0, len(t)]))[0]
        want = whole(t)
        assert got.argmax() == want.argmax() or abs(np.sort(want)[-1] - np.sort(want)[-2]) < 0.02
        np.testing.assert_allclose(got, want, atol=1e-5 if len(t) <= language_id.CONTEXT + 1 else 0.02)


# --- quality rules ---
def test_verdicts_against_a_plain_version(spark):
    rng = random.Random(17)
    docs = []
    for k in range(500):
        words = [rng.choice(["alpha", "be", "gammadelta", "##", "x"]) + str(rng.randrange(60)) for _ in range(rng.randint(15, 60))]
        lines = [" ".join(words[i : i + 6]) for i in range(0, len(words), 6)]
        lines += [lines[0]] * rng.choice([0] * 12 + [1, 4])
        docs.append((k, "\n".join(lines) + " $$" * rng.choice([0] * 25 + [1] * 3 + [30]), rng.choice(["en", "fr", None]), rng.choice(["a", "b", "b", "b", None]), 0))
    df = spark.createDataFrame(docs, SCHEMA)
    out = {r["doc_id"]: r for r in quality_rules.judge(df).collect()}
    again = {r["doc_id"]: r["kept"] for r in quality_rules.judge(df.repartition(7)).collect()}
    assert again == {k: r["kept"] for k, r in out.items()}
    per = {"symbol_rate": ("n_symbols", "word_chars", 3), "dup_line_rate": ("n_dup_lines", "n_lines", 3), "repeat_rate": ("n_repeat_words", "n_words", 48), "word_length": ("word_chars", "n_words", None)}
    value = lambda r, m: r[per[m][0]] / max(1, r[per[m][1]])

    def edges(values, d, upper):
        v = sorted(values)[-(-len(values) * d // 10) - 1]
        return 0.0 if v == 0 else 1.02 ** (np.ceil(np.log(v) / np.log(1.02)) - (0 if upper else 1))

    def fence(rows, m, upper):
        vs = [value(r, m) for r in rows]
        d = 9 if upper else 1
        return edges(vs, d, upper) + 2 * (edges(vs, d, upper) - edges(vs, 5, upper))

    passed = [r for r in out.values() if not r["base_failed"]]
    assert 100 < len(passed) < 500
    n_kept = 0
    for r in out.values():
        own = [x for x in passed if (x["lang"], x["source"]) == (r["lang"], r["source"])]
        all_ = [x for x in passed if x["lang"] == r["lang"]]
        ok = not r["base_failed"]
        if ok:
            share = 200 / (len(own) + 200)
            for m, (c, _, few) in per.items():
                top, wide = fence(own, m, True), fence(all_, m, True)
                top += share * (max(top, wide) - top)
                if few is not None:
                    ok &= r[c] <= few or value(r, m) <= top * (1 + 1e-9)
                else:
                    low, wider = fence(own, m, False), fence(all_, m, False)
                    low += share * (min(low, wider) - low)
                    slack = 3 * r["word_chars"] ** 0.5 / max(1, r["n_words"])
                    ok &= value(r, m) - slack <= top * (1 + 1e-9) and value(r, m) + slack >= low * (1 - 1e-9)
        assert r["kept"] == ok, r
        n_kept += ok
    assert 0 < n_kept < len(passed)


# --- packing ---
def plain_two_fit(counts, size):
    """Bin by bin, piece by piece."""
    left = [n for n in range(len(counts) - 1, 0, -1) for _ in range(counts[n])]
    bins = []
    while left:
        held, gap = [], size
        for n in list(left):
            if n <= gap:
                held.append(n)
                left.remove(n)
                gap -= n
        if gap and left:
            room, smallest = gap + held[-1], held[-1]
            best = max(((a + b, -a) for i, a in enumerate(left) for b in left[i + 1 :] if a + b <= room), default=(0, 0))
            best = max(best, *[(a + b, -min(a, b)) for i, a in enumerate(left) for b in left[i + 1 :] if a + b <= room], (0, 0))
            if best[0] > smallest:
                a = -best[1]
                left.remove(a)
                left.remove(best[0] - a)
                left.append(smallest)
                left.sort(reverse=True)
                held[-1:] = [best[0] - a, a]
        bins.append(sorted(held))
    return bins


def test_words_by_the_model_alone_equal_the_library():
    encoder = packing.WordEncoder(public.path("word_bpe_49k.json"))
    words = ["a", "naïve", "é", "èpareier", "'", "'s", "''", "¡¿", "ªº", "µ", "7", "²", "ß", "x" * 300, "ø" * 40, "~}{", "\u0307"]
    assert [encoder.by_model(w) for w in words] == [encoder.by_library(w) for w in words]
    for text in ["İstanbul's ÉCOLE  n°5\tdon't", "ÀÉ" * 50, "a 'll 'LL"]:
        assert encoder.ids(text) == encoder.by_library(text) == encoder.ids(text)
    assert packing.encoder_of(public.path("word_bpe_49k.json")) is packing.encoder_of(public.path("word_bpe_49k.json"))


def test_histogram_packing_against_piece_by_piece():
    rng = np.random.default_rng(3)
    for _ in range(60):
        size = int(rng.integers(5, 40))
        counts = rng.integers(0, 6, size + 1)
        counts[0] = 0
        got = [sorted(held) for repeats, held in packing.pack_histogram(counts, size) for _ in range(repeats)]
        want = plain_two_fit(counts.tolist(), size)
        assert len(got) <= len(want) + 1 and sum(map(sum, got)) == sum(map(sum, want))
        assert all(sum(b) <= size for b in got)
        assert len(got) >= -(-sum(map(sum, got)) // size)
        assert got[0] == want[0]


# --- chat grammar and loss mask ---
def test_parser_refuses_what_is_not_of_the_grammar(spark):
    s, e = chat_format.START, chat_format.END
    good = ["", f"{s}user\nhi{e}\n", f"{s}user\n{e}\n{s}\na\nb{e}\n", f"<|escaped|>{s}u\\nv\nx<\\|im_end|>{e}\n"]
    bad = [f"{s}user\nhi", f"{s}user\nhi{e}", f"x{s}user\nhi{e}\n", f"{s}user\nhi{e}\nrest", f"{s}user\nhi{e}\nrest{e}\n", f"{s}user hi{e}\n", f"{s}{e}\n", f"{s}us{e}er\nhi{e}\n"]
    df = spark.createDataFrame([(i, x) for i, x in enumerate(good + bad)], "i int, x string").select("i", chat_format.parse(F.col("x")).alias("t"))
    got = {r["i"]: r["t"] if r["t"] is None else [tuple(t) for t in r["t"]] for r in df.collect()}
    assert [got[i] for i in range(len(good))] == [[], [("user", "hi")], [("user", ""), ("", "a\nb")], [("u\nv", "x<|im_end|>")]]
    assert all(got[len(good) + i] is None for i in range(len(bad))), got


def test_loss_mask_over_the_formatted_string(spark):
    rng = random.Random(6)
    bits = ["<|im_end|>", "<|im_start|>assistant\n", "\n", "\\", "<|", "é😀", "ok", "<|escaped|>"]
    made = [(c, t, rng.choice(["user", "assistant", "assistant", None, "a\nb"]), "".join(rng.choice(bits if c % 2 else ["hé", "\n", "you"]) for _ in range(rng.randint(0, 5)))) for c in range(60) for t in range(6)]
    made += [(99, t, "assistant" if t % 2 else "user", f"turn {t} " * 20) for t in range(3000)]  # a very long conversation
    df = spark.createDataFrame(made, "conv_id long, turn long, role string, text string").withColumn("plain", F.lit("x")).withColumn("k", F.lit("y")).withColumn("source", F.lit("z"))
    for r in chat_format.format_conversations(df).collect():
        own = [(x[2] or "", x[3]) for x in sorted(made) if x[0] == r["conv_id"]] if r["conv_id"] == 99 else [(x[2] or "", x[3]) for x in sorted((x for x in made if x[0] == r["conv_id"]), key=lambda x: x[1])]
        parts = [r["rendered"][a:b] for a, b in r["loss_spans"]]
        if r["escaped"]:
            parts = [p.replace("<\\|", "<|").replace("\\\\", "\\") for p in parts]
        assert parts == [t for role, t in own if role == "assistant"] and "".join(parts) == r["loss"]
        assert r["round_trip"] and [tuple(t) for t in r["turns"]] == own


# --- token counts of other scripts ---
def test_token_totals_never_ask_the_library():
    c = tokens.PrefixCounter(public.path("byte_bpe_50k.json"))
    rng = random.Random(8)
    for _ in range(300):
        t = "".join(rng.choice(["a", " the", "日本語", "Привет", "😀", "　", " ", "\n", "عربى", "ไทย", "é", "é", "٣٤", "\x1c", "\x85", "’s", "'s", "<|endoftext|>", "—"]) for _ in range(rng.randint(0, 30)))
        want = len(c.library.encode(t, add_special_tokens=False).ids)
        assert c.total(t) == want == c.prefixes(t)[-1], t


def test_arrays_of_a_step_stay_small(spark, monkeypatch):
    """A large batch goes through hashing in steps; numpy reports what it holds to tracemalloc."""
    import tracemalloc

    import pyarrow as pa

    from starfit.llm import near_dedup

    docs = spark.createDataFrame([(0, "")], "doc_id long, text string")
    runs = []
    monkeypatch.setattr(type(docs), "mapInArrow", lambda self, run, schema: runs.append(run))
    near_dedup.sketches(docs)
    quality_model.score(docs, np.zeros((1 << 18) + 1, np.float32))
    batch = pa.record_batch({"doc_id": range(60), "text": ["some words of a text " * 5000] * 60})
    assert len(runs) == 2
    for run in runs:
        tracemalloc.start()
        assert sum(b.num_rows for b in run(iter([batch]))) == 60
        most = tracemalloc.get_traced_memory()[1]
        tracemalloc.stop()
        assert most < 60e6


def test_a_cut_sends_python_few_rows_at_once(spark):
    from starfit.llm.common import cut

    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(key)

    def sizes(batches):
        for b in batches:
            yield b.select(["id"]).slice(0, 0) if not b.num_rows else b.from_pydict({"id": [b.num_rows]})

    rows = spark.range(0, 5000, 1, 1).mapInArrow(sizes, "id long")
    assert [r["id"] for r in cut(rows, 1000).collect()] == [1000] * 5
    assert spark.conf.get(key) == before
    assert [r["id"] for r in rows.collect()] == [5000]


def test_search_of_a_large_batch_takes_little_memory(spark, monkeypatch):
    import tracemalloc

    import pyarrow as pa

    from starfit.llm import common, decontaminate

    docs = spark.createDataFrame([(0, "")], "doc_id long, text string")
    bench = spark.createDataFrame([("a", "one two three four five six seven eight nine ten eleven")], "item_id string, text string")
    clean = decontaminate.keep_clean
    runs = []
    blocks = list(decontaminate.blocks(bench, 10, 1000))
    monkeypatch.setattr(decontaminate, "blocks", lambda *_: iter(blocks))
    monkeypatch.setattr(type(docs), "mapInArrow", lambda self, run, schema: runs.append(run))
    clean(docs, bench)
    (run,) = runs
    batch = pa.record_batch({"doc_id": range(60), "text": ["some words of a text " * 5000] * 59 + ["One two three four five six seven eight nine ten"]})
    common._powers.clear()
    tracemalloc.start()
    assert sum(b.num_rows for b in run(iter([batch]))) == 59
    most = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert most < 60e6


def test_other_operators_steps_empty_the_encoder(spark, monkeypatch):
    from starfit import _tokenizer_assets as public

    from starfit.llm import near_dedup

    docs = spark.createDataFrame([(0, "")], "doc_id long, text string")
    runs = []
    monkeypatch.setattr(type(docs), "mapInArrow", lambda self, run, schema: runs.append(run))
    near_dedup.sketches(docs)
    packing.encoder_of(public.path("word_bpe_49k.json"))
    assert list(runs[0](iter([]))) == []
    assert packing.encoder_of.cache_info().currsize == 0


def test_who_writes_what_near_dedup_keeps_runs_no_python(spark, sf):
    from starfit.llm import near_dedup

    plan = near_dedup.keep_one(spark.read.parquet(f"{sf}/documents.parquet"))._jdf.queryExecution().executedPlan().toString()
    assert "InArrow" not in plan and "Python" not in plan
