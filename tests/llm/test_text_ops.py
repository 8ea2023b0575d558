"""Text operators on edge cases and against brute-force versions."""

import collections
import hashlib
import math
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from tributary.llm import chat, lines, minhash, mixing, packing, quality, shingles, tokens, toxicity
from tributary.llm.shingles import jaccard, shingle_set, word_hashes
from tributary.plans.snapshot import Workspace

DIR = "/root/testdata/sf0.001"
SCHEMA = "doc_id bigint, text string, lang string, source string, n_chars bigint"


def docs(spark, texts, source="s"):
    return spark.createDataFrame([(i, t, "en", source, len(t or "")) for i, t in enumerate(texts)], SCHEMA)


def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def components(n, links):
    root = list(range(n))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in links:
        a, b = sorted((find(a), find(b)))
        root[b] = a
    return [find(i) for i in range(n)]


# -- tokens and packing ----------------------------------------------------------------------------

ODD = ["", None, "a", "<|endoftext|> x", "İstanbul ﬁ ß", "x\x1cy z", "'S 'll I'LL it's", "   \n\n a  b ", "é é", "x" * 3000, "漢字 かな", "a<|startoftext|>b"]


def test_token_counts_equal_the_library(spark):
    own = tokens.load(tokens.vocabulary_path("byte_bpe_50k.json"))
    texts = ODD + [r["text"] for r in spark.read.parquet(f"{DIR}/documents.parquet").orderBy("doc_id").limit(40).collect()]
    got = {r["doc_id"]: r for r in tokens.count_tokens(docs(spark, texts).withColumn("n_tokens", F.lit("clash"))).collect()}
    for i, t in enumerate(texts):
        n = len(own.encode(t or "", add_special_tokens=False).ids)
        assert (got[i]["n_tokens"], got[i]["n_bytes"], got[i]["over_limit"]) == (n, len((t or "").encode()), n > 1024)
    assert tokens.count_tokens(empty(spark)).count() == 0


def test_whole_tokens_are_proven(spark):
    t = tokens.load(tokens.vocabulary_path("byte_bpe_50k.json"))
    whole = tokens.proven_whole(t)
    assert len(whole) > 40_000
    assert all(len(t.encode(s).ids) == 1 for s in list(whole)[:500])


def test_packing_round_trip(spark):
    own = tokens.load(tokens.vocabulary_path("word_bpe_49k.json"))
    texts = ODD + ["word " * 700, "one two three " * 300]
    d = docs(spark, texts)
    d = d.unionByName(d.limit(3))
    got = packing.pack(d, capacity=256, keep_ids=True).toPandas()
    for i, t in enumerate(texts):
        ids = own.encode(t or "", add_special_tokens=False).ids + [1]
        mine = got[got.doc_id == i].drop_duplicates("piece").sort_values("piece")
        assert [int(x) for row in mine.ids for x in row] == ids
        for r in mine.itertuples():
            part = ids[r.start : r.start + r.length]
            assert r.ids_crc32 == zlib.crc32(np.asarray(part, "<u4").tobytes())
    got = got.sort_values(["sequence_id", "offset"])
    g = got.groupby("sequence_id")
    assert (got.offset == g.length.cumsum() - got.length).all() and g.length.sum().max() <= 256
    assert packing.pack(empty(spark)).count() == 0


def test_plan_is_tight():
    rng = np.random.default_rng(3)
    for _ in range(5):
        sizes = np.concatenate([rng.integers(1, 1000, 200), rng.integers(1, 120, 400)])
        counts = dict(collections.Counter(int(x) for x in sizes))
        segments, n = packing.plan(counts, 1000)
        fill = collections.Counter()
        placed = collections.Counter()
        for length, _, count, first, _ in segments.tolist():
            placed[length] += count
            for k in range(count):
                fill[first + k] += length
        assert placed == counts and max(fill.values()) <= 1000 and len(fill) == n
        assert n <= math.ceil(sizes.sum() / 1000) + 8


# -- near duplicates -------------------------------------------------------------------------------


def words_of(text):
    low = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "")
    return [w for w in "".join(" " if c in " \t\n\x0b\x0c\r" else c for c in low).split(" ") if w]


def true_set(text, width):
    w = words_of(text)
    return {tuple(w[i : i + width]) for i in range(max(1, len(w) - width + 1))} if w else set()


def test_shingle_sets():
    for t in ["", " \n", "one", "A b", "a B\x0bc\td e", "x " * 50, "é\xa0x y z w"]:
        assert len(shingle_set(t, 4)) == len(true_set(t, 4))
        assert len(word_hashes(t)) == len(words_of(t))
    a, b = shingle_set("a b c d e f", 4), shingle_set("A B c d e x", 4)
    assert jaccard(a, b) == (2, 4)


def test_near_duplicates_equal_brute_force(spark):
    rng = np.random.default_rng(5)
    vocab = [f"w{i}" for i in range(500)]
    base = [list(rng.choice(vocab, 120)) for _ in range(6)]
    texts = [None, "", "  ", "one", "ONE", "a b", "x y z"]
    passage = " ".join(rng.choice(vocab, 30))
    for k in range(90):
        t = list(base[k % 6])
        for i in rng.choice(len(t), int(rng.integers(0, 6)), replace=False):
            t[i] = str(rng.choice(vocab))
        texts.append(" ".join(t) + (f" {passage}" if k % 4 == 0 else ""))
    texts += [" ".join(rng.choice(vocab, 15)) + " " + passage for _ in range(40)] + [texts[-1]] * 20
    sets = [true_set(t, 4) for t in texts]
    links = [(i, j) for i in range(len(sets)) for j in range(i) if sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= 80 * len(sets[i] | sets[j])]
    want = components(len(texts), links)
    for how in (None, minhash.whole(80)):
        got = minhash.near_duplicates(docs(spark, texts).withColumn("kept", F.lit(1)), width=4, how=how).orderBy("doc_id").collect()
        assert [r["component_id"] for r in got] == want
    assert [r["n_shingles"] for r in got] == [len(s) for s in sets]
    assert all(r["kept"] == (r["doc_id"] == r["component_id"]) for r in got)


def test_near_duplicates_edges(spark):
    assert minhash.near_duplicates(empty(spark)).count() == 0
    d = spark.createDataFrame([(None, "a b c d e f"), (3, "a b c d e f"), (3, "a b c d e f"), (7, "a b c d e f")], "doc_id bigint, text string")
    got = sorted((str(r["doc_id"]), str(r["component_id"]), r["kept"]) for r in minhash.near_duplicates(d).collect())
    assert got == [("3", "3", True), ("3", "3", True), ("7", "3", False), ("None", "None", True)]


def test_very_long_texts_are_hashed_by_pieces(spark, monkeypatch):
    rng = np.random.default_rng(9)
    words = [f"w{i}" for i in rng.integers(0, 5000, 40_000)]
    long, edited, unbroken = " ".join(words), " ".join([*words[:-300], *["new"] * 300]), "x" * 300_000
    whole = [shingle_set(t, 4).tolist() for t in (long, edited, unbroken)]
    monkeypatch.setattr(shingles, "STRIDE", 1 << 10)
    assert [shingle_set(t, 4).tolist() for t in (long, edited, unbroken)] == whole
    d = docs(spark, [long, edited, unbroken, "short text of its own", long])
    assert [r["component_id"] for r in minhash.near_duplicates(d).orderBy("doc_id").collect()] == [0, 0, 2, 3, 0]
    line = " ".join(words[:50])
    texts = ["\n".join(" ".join(words[i : i + 20]) for i in range(0, 40_000, 20)), f"own words of this text alone\n{' '.join(words[400:420])}", f"{line}\nz"]
    got = {r["doc_id"]: r["removed"] for r in lines.dedup_lines(docs(spark, texts)).collect()}
    assert got == {0: [], 1: [1], 2: []}


# -- lines -------------------------------------------------------------------------------------------


def test_patience():
    assert lines.patience([1, 2, 3, 4], [9, 2, 3, 8, 4]) == [(1, 1), (2, 2), (3, 4)]
    assert lines.patience([1, 2], [2, 1]) in ([(0, 1)], [(1, 0)])
    assert lines.patience([5, 5, 5], [5, 5]) == [(0, 0), (1, 1)]
    assert lines.patience([0, 1], [0, 2]) == []
    assert lines.common_blocks([1, 2, 3], [1, 2, 9, 3], [3, 3, 9, 2], 5) == [0, 1]


def brute_blocks(a, b, words, least):
    """Lines of all runs between non-blank lines that both hold and that have enough words."""
    out = set()
    for i in range(len(b)):
        for j in range(i, len(b)):
            if b[i] and b[j] and sum(words[i : j + 1]) >= least and any(a[x : x + j + 1 - i] == b[i : j + 1] for x in range(len(a))):
                out.update(range(i, j + 1))
    return sorted(out)


def test_common_blocks_are_whole():
    assert lines.patience([1, 2, 5, 2, 7, 9], [1, 5, 2, 7, 2, 9])[:2] == [(0, 0), (2, 1)]
    assert lines.common_blocks([1, 2, 3], [1, 3, 1, 2], [6, 6, 6, 6], 5) == [0, 1, 2, 3]
    assert lines.common_blocks([1, 2, 3, 4], [3, 4, 1, 2], [3, 3, 3, 3], 5) == [0, 1, 2, 3]
    assert lines.common_blocks([1, 0, 2, 0], [0, 1, 0, 2, 0], [0, 3, 0, 2, 0], 5) == [1, 2, 3]
    rng = np.random.default_rng(3)
    for _ in range(1500):
        size = np.concatenate([[0], rng.integers(1, 7, 9)])
        kinds = int(rng.integers(2, 10))
        a, b = (rng.integers(0, kinds, rng.integers(0, 14)).tolist() for _ in range(2))
        words = [int(size[k]) for k in b]
        assert lines.common_blocks(a, b, words, 5) == brute_blocks(a, b, words, 5), (a, b, words)


def test_line_dedup(spark):
    long = "this passage is long enough to be cut from later documents"
    texts = [f"first\n{long}\nend of one", f"second\n{long.upper()}\n\nend of two", None, "", long, "short line\nfirst", f"{long} \nown words here that nobody else has"]
    got = {r["doc_id"]: r for r in lines.dedup_lines(docs(spark, texts).withColumn("removed", F.lit(1))).collect()}
    assert got[0]["text"] == texts[0] and got[0]["removed"] == []
    assert got[1]["text"] == "second\n\nend of two" and got[1]["removed"] == [1]
    assert got[2]["text"] is None and got[3]["text"] == "" and got[4]["text"] == ""
    assert got[5]["text"] == texts[5] and got[6]["text"] == "own words here that nobody else has"
    assert lines.dedup_lines(empty(spark)).count() == 0
    rows = spark.createDataFrame([(None, long), (1, long), (1, "other\ntext"), (2, long)], "doc_id bigint, text string")
    out = sorted((str(r["doc_id"]), r["text"]) for r in lines.dedup_lines(rows).collect())
    assert out == [("1", "other\ntext"), ("1", long), ("2", ""), ("None", long)]


def test_line_dedup_finds_every_holder(spark):
    one, two = "three short words", "also three words"
    texts = [None, f"{one}\nx", f"{two}\ny", f"{one}\n{two}", f"{one}\n{two}\nz", f"{two}\n{one}", f"new\n{two}\n{one}"]
    got = {r["doc_id"]: r["removed"] for r in lines.dedup_lines(docs(spark, texts)).collect()}
    assert got == {0: [], 1: [], 2: [], 3: [], 4: [0, 1], 5: [], 6: [1, 2]}
    rng = np.random.default_rng(5)
    pool = [[], *[[f"w{k}x{i}" for i in range(int(rng.integers(1, 7)))] for k in range(12)]]
    kinds = [rng.integers(0, len(pool), int(rng.integers(1, 12))).tolist() for _ in range(60)]
    got = {r["doc_id"]: r["removed"] for r in lines.dedup_lines(docs(spark, ["\n".join(" ".join(pool[k]) for k in t) for t in kinds])).collect()}
    for d, t in enumerate(kinds):
        want = set().union(*[brute_blocks(e, t, [len(pool[k]) for k in t], 5) for e in kinds[:d]])
        assert got[d] == sorted(want), (d, t)


# -- chat --------------------------------------------------------------------------------------------


def test_templates():
    r = chat.compile_template("{% set a = 'x' + 'y' %}{% for m in ms %}{{ loop.index }}{% if m.r == 'u' and not loop.last %}<{{ m.t | upper }}>{% elif m.r in 'ab' %}[{{ m.t }}]{% else %}{{ a }}{% endif %}{% endfor %}")
    assert r({"ms": [{"r": "u", "t": "q"}, {"r": "a", "t": None}, {"r": "z"}]})[0] == "1<Q>2[]3xy"
    text, spans = chat.compile_template("a{% generation %}{{ t }}{% endgeneration %}b")({"t": "éx"})
    assert text == "aéxb" and spans == [(1, 3)]
    assert chat.fold_body(chat.parse("a{# note #}{{ 'b' | upper }}{% if 1 == 2 %}no{% else %}c{% endif %}")) == (chat.Out(chat.Const("aBc")),)
    for bad in ("{{ a.__class__ }}", "{{ f() }}", "{% import x %}", "{% for x in y %}", "{{ 'a }}", "{{ a | eval }}", "{{ a b }}"):
        with pytest.raises(chat.TemplateError):
            chat.compile_template(bad)({})


def test_escapes_are_reversible():
    for t in ["<|", "<\\|", "<\\\\|x<|end|>", "a<b|c", "<|text|><|end|>", "<", "|"]:
        assert chat.unescape(chat.escape(t)) == t and "<|" not in chat.escape(t)


def test_conversations(spark):
    rows = spark.createDataFrame(
        [(1, 1, "assistant", "<|end|><|turn|>x"), (1, 0, "user", None), (None, 0, "user", "n"), (2, 5, "assistant", "b"), (2, 5, "assistant", "b"), (3, None, None, "")],
        "conv_id bigint, turn bigint, role string, text string",
    ).withColumn("formatted", F.lit(1))
    done = chat.format_conversations(rows)
    turns = {r["conv_id"]: (chat.read_back(r["formatted"]), [chat.unescape(r["formatted"][s["start"] : s["stop"]]) for s in r["loss_spans"]]) for r in done.collect()}
    assert turns[1] == ([("user", ""), ("assistant", "<|end|><|turn|>x")], ["<|end|><|turn|>x"])
    assert turns[2][1] == ["b", "b"] and turns[None][1] == [] and turns[3][0] == [("", "")]
    digest = {r["conv_id"]: r for r in chat.digest_formatted(done).collect()}
    assert digest[1]["turns_sha256"] == hashlib.sha256("user\n\nassistant\n<|end|><|turn|>x\n".encode()).hexdigest()
    assert digest[2]["loss_chars"] == 2
    assert chat.format_conversations(rows.limit(0)).count() == 0


# -- classifiers ------------------------------------------------------------------------------------


def held_out(spark, sf, keep):
    d, labels = spark.read.parquet(f"/root/testdata/{sf}/documents.parquet"), spark.read.parquet(f"/root/testdata/{sf}/labels.parquet")
    chain = toxicity.train(d, labels.where(keep))
    got = toxicity.score(d, chain).join(labels.where(f"not ({keep})").select("doc_id", F.col("toxic").alias("y")), "doc_id").toPandas()
    return chain, got.toxic[got.y == 1].mean(), got.toxic[got.y == 0].mean()


def test_toxicity_held_out(spark):
    chain, recall, false = held_out(spark, "sf0.1", "doc_id % 2 = 0")
    assert len(chain.links) == toxicity.CATEGORIES + 1 and len(chain.links[-1]) == len(chain.terms) + toxicity.CATEGORIES + 1
    assert len(chain.centres) == toxicity.CATEGORIES and recall > 0.85 and false < 0.01
    # some two hundred labels, of which two dozen are toxic, in four languages
    for sf, keep in (("sf0.01", "doc_id % 2 = 0"), ("sf0.1", "doc_id % 20 = 3")):
        _, recall, false = held_out(spark, sf, keep)
        assert recall > 0.5 and false < 0.01


def test_toxicity_of_a_handful(spark):
    """Twelve labels are enough where the evidence is plain."""
    texts = [f"calm words number{i} of plain talk" for i in range(8)] + [f"you vile{i} rotten person{i}" for i in range(4)]
    d = docs(spark, [*texts, "that vile and rotten person", "plain calm thing"])
    labels = spark.createDataFrame([(i, int(i >= 8)) for i in range(12)], "doc_id bigint, toxic int")
    got = {r["doc_id"]: r["toxic"] for r in toxicity.score(d, toxicity.train(d, labels)).collect()}
    assert got[12] and not got[13] and all(got[i] == (i >= 8) for i in range(12))


def test_toxicity_edges(spark):
    d = docs(spark, ["", None, "fine", "fine", "rotten " * 400_000]).unionByName(spark.createDataFrame([(None, "rotten", "en", "s", 6)], SCHEMA))
    none = toxicity.train(d, spark.createDataFrame([], "doc_id bigint, toxic int"))
    assert none is None and not any(r["toxic"] for r in toxicity.score(d, none).collect())
    assert toxicity.score(empty(spark), none).count() == 0
    chain = toxicity.Chain(["rotten"], np.zeros((0, 1)), [np.array([0.0] * n + [-9.0]) for n in (1, 2, 3)] + [np.array([9.0, 0, 0, 0, -4.0])])
    got = toxicity.score(d, chain).collect()
    assert sorted(r["toxic"] for r in got) == [False] * 4 + [True] * 2 and [r["toxic"] for r in got if r["doc_id"] is None] == [True]
    clash = toxicity.score_rows(d.withColumn("toxic", F.lit(1)), chain)
    assert clash.columns == [*d.columns, "toxic_given", "toxicity", "toxic"] and clash.where("toxic_given = 1").count() == 6


def test_quality_held_out(spark):
    d, labels = spark.read.parquet("/root/testdata/sf0.01/documents.parquet"), spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    got = quality.score(d, quality.train(d, labels)).join(labels, "doc_id").toPandas()
    held = got[got.held_out]
    assert (held.predicted == held.quality).mean() > 0.95
    assert all(held_out == (zlib.crc32(str(i).encode()) % 3 == 1) for i, held_out in zip(got.doc_id, got.held_out, strict=True))


def test_quality_edges(spark):
    d = docs(spark, [None, "", "   ", "word"])
    assert [r["score"] for r in quality.score(d, None).collect()] == [0.5] * 4
    assert quality.score(empty(spark), None).count() == 0
    x = np.random.default_rng(0).normal(size=(200, 3))
    y = (x[:, 0] ** 2 > 1).astype(int)
    m = quality.fit(x, y)
    assert ((m.score(x) >= 0.5) == y).mean() > 0.85
    # log densities by the covariances themselves
    z = np.clip((x - m.centre) / m.scale, -8, 8)
    dens = []
    for k in (0, 1):
        cover = np.linalg.inv(m.factors[k].T @ m.factors[k])
        apart = z - m.means[k]
        dens.append(m.prior[k] - 0.5 * ((apart @ np.linalg.inv(cover) * apart).sum(axis=1) + np.linalg.slogdet(cover)[1]))
    assert np.allclose(m.score(x), 1 / (1 + np.exp(-(dens[1] - dens[0]) / quality.TEMPER)))
    odd = d.unionByName(spark.createDataFrame([(None, "word", "en", "s", 4), (3, "word", "en", "s", 4), (9, "word " * 300_000, "en", "s", 1)], SCHEMA)).withColumn("score", F.lit("clash"))
    wide = np.random.default_rng(1).normal(size=(100, len(quality.statistics("a"))))
    got = quality.score(odd, quality.fit(wide, (wide[:, 0] > 0).astype(int))).collect()
    assert len(got) == 7 and all(0 <= r["score"] <= 1 for r in got) and sum(r["doc_id"] is None for r in got) == 1


def test_packing_of_very_long_texts(spark):
    d = docs(spark, ["word " * 30_000, None, "x" * 100_000, "a b c"]).withColumn("offset", F.lit("clash"))
    got = packing.pack(d).toPandas()
    assert got.groupby("sequence_id").length.sum().max() <= 4096 and got[got.doc_id == 0].length.sum() == 30_001
    assert (got[got.doc_id == 0].sort_values("piece").length.iloc[:-1] == 4096).all()


# -- mixing ------------------------------------------------------------------------------------------


def brute_targets(sizes, weights=(5, 2, 1)):
    names = sorted((s for s in sizes if s is not None), key=lambda s: [ord(c) for c in s]) + [s for s in sizes if s is None]
    w = {s: weights[i % 3] for i, s in enumerate(names)}
    total, full = sum(sizes.values()), set()
    while True:
        rest = total - sum(3 * sizes[s] for s in full)
        live = sum(w[s] for s in names if s not in full)
        target = {s: 3 * sizes[s] if s in full else rest * w[s] / live for s in names}
        above = {s for s in names if s not in full and target[s] > 3 * sizes[s]}
        if not above:
            return target
        full |= above


def direct_rates(size, target, most=3):
    """Rates min(most, exp(t * size)) that take the target, by halving."""
    if target >= most * size.sum():
        return np.full(len(size), float(most))
    low, high = -50.0, 50.0
    for _ in range(200):
        t = (low + high) / 2
        low, high = (t, high) if (size * np.minimum(most, np.exp(np.minimum(t * size, 700)))).sum() < target else (low, t)
    return np.minimum(most, np.exp(np.minimum(low * size, 700)))


def test_rates_equal_a_direct_solution(spark):
    """Each source's rates are those that the balance has alone, and no other rates that take as much are as close to one."""
    rng = np.random.default_rng(4)
    lots = {"a": rng.integers(1, 400, 300), "b": rng.integers(1, 30, 200), "c": np.array([1, 1, 9000]), "d": rng.integers(5, 6, 50), "e": np.array([0, 0])}
    rows = [(s, int(z), 1) for s, size in lots.items() for z in size]
    histogram = spark.createDataFrame(rows, "source string, size bigint, n int").groupBy("source", "size").agg(F.sum("n").alias("n"))
    ws = Workspace(spark, "rates")
    histogram = ws.put(histogram)
    targets = mixing.source_targets(ws, histogram)
    done, steps = mixing.tilted_rates(ws, targets, histogram)
    assert 2 < steps < 40
    for r in done.collect():
        size = lots[r["source"]].astype(float)
        if not size.sum():
            assert r["tilt"] is None and r["target"] == 0
            continue
        want = direct_rates(size, r["target"])
        got = np.minimum(3, np.exp(r["tilt"] * size / r["mean"])) if r["tilt"] is not None else np.full(len(size), 3.0)
        assert np.allclose(got, want, rtol=1e-5) and abs((got * size).sum() - r["target"]) <= 1e-6 * r["target"]
        apart = lambda x: (x * np.log(np.maximum(x, 1e-300)) - x + 1).sum()
        for _ in range(20):
            shift = rng.normal(size=len(size)) * 1e-3
            shift -= size * (shift @ size) / (size @ size)
            other = got + shift
            assert (other < 0).any() or (other > 3).any() or apart(other) >= apart(got) - 1e-9


def test_mixing_many_alike(spark):
    """Rows that are alike in everything are rounded in lots of their own."""
    rows = [(7, "one two three", "a")] * 3000 + [(i, "w " * 5, "b") for i in range(100)] + [(None, "x y", "b")] * 5
    got = mixing.mix(spark.createDataFrame(rows, "doc_id bigint, text string, source string")).toPandas()
    assert len(got) == len(rows) and got.copies.max() <= 3 and got.doc_id.isna().sum() == 5
    for _, part in got.groupby("source"):
        assert abs(part.taken.sum() - part.target.iloc[0]) <= 30


def test_mixing(spark):
    rng = np.random.default_rng(1)
    rows = [(i, " ".join(["w"] * int(rng.integers(0, 60))), ["b", "a", None, "é", "tiny"][int(rng.integers(0, 4)) if i % 40 else 4]) for i in range(600)] + [(601, None, "a"), (5, "x y", "a")]
    d = spark.createDataFrame(rows, "doc_id bigint, text string, source string").withColumn("target", F.lit("clash"))
    got = mixing.mix(d).toPandas()
    sizes = collections.Counter()
    for _, t, s in rows:
        sizes[s] += len((t or "").split())
    want = brute_targets(dict(sizes))
    assert len(got) == len(rows) and (got.taken <= 3 * got["size"]).all()
    for s, part in got.groupby("source", dropna=False):
        s = None if not isinstance(s, str) else s
        assert abs(part.target.iloc[0] - want[s]) < 1e-6 * max(1, want[s]) and (part.source_size == sizes[s]).all()
        assert abs(part.taken.sum() - want[s]) <= max(3, 0.02 * want[s])
    again = mixing.mix(d).toPandas()
    key = ["doc_id", "size", "taken"]
    assert sorted(map(tuple, got[key].values.tolist())) == sorted(map(tuple, again[key].values.tolist()))
    assert mixing.mix(empty(spark)).count() == 0
