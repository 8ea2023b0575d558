"""The pipeline's stages on the smallest tables, each held against what it may do to its own input."""

import collections
import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from tributary.llm import tokens, toxicity

DIR = "/root/testdata/sf0.001"


def line_rows(text):
    parts = [line.split() for line in text.split("\n")]
    return [" ".join(p).lower() for p in parts], [len(p) for p in parts]


def common_runs(a, b, words, least=5):
    """Lines of ``b`` in runs that ``a`` holds too, by the table of common suffixes; blank lines at the ends of a run don't count."""
    out, last = set(), [0] * (len(a) + 1)
    longest = [0] * len(b)
    for j, y in enumerate(b):
        row = [0] * (len(a) + 1)
        for i, x in enumerate(a):
            if x == y:
                row[i + 1] = last[i] + 1
        longest[j], last = max(row), row
        start = j - longest[j] + 1
        while start <= j and not b[start]:
            start += 1
        if b[j] and start <= j and sum(words[start : j + 1]) >= least:
            out.update(range(start, j + 1))
    return out


def shingles_of(text, width=5):
    words = re.findall("[^\\x20\x09-\x0D]+", "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text))
    return {tuple(words[i : i + width]) for i in range(max(1, len(words) - width + 1))} if words else set()


def brute_stages(spark, rows):
    """What the first three stages keep of (doc_id, text) rows with different ids: ids with texts."""
    frame = spark.read.parquet(f"{DIR}/documents.parquet")
    chain = toxicity.train(frame, spark.read.parquet(f"{DIR}/labels.parquet"))
    rows = sorted((i, t) for i, t in rows if chain.probabilities([chain.held(t or "")])[0, -1] < 0.5)
    clean = dict(rows)
    lined = {}
    for n, (i, text) in enumerate(rows):
        keys, words = line_rows(text)
        gone = set().union(*[common_runs(line_rows(earlier)[0], keys, words) for _, earlier in rows[:n]])
        kept = "\n".join(line for k, line in enumerate(text.split("\n")) if k not in gone)
        if not gone or kept.strip(" "):
            lined[i] = kept if gone else text
    sets = {i: shingles_of(t) for i, t in lined.items()}
    root = {i: i for i in lined}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i in lined:
        for j in lined:
            if j < i and sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= 80 * len(sets[i] | sets[j]):
                a, b = sorted((find(i), find(j)))
                root[b] = a
    return clean, lined, {i for i in lined if find(i) == i}


@pytest.fixture(scope="module")
def stages(spark, tmp_path_factory):
    base = tmp_path_factory.mktemp("stages")
    docs = spark.read.parquet(f"{DIR}/documents.parquet")
    seen = [docs.toPandas()]
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        stage(spark, docs, DIR).write.parquet(f"{base}/{k}")
        docs = spark.read.parquet(f"{base}/{k}")
        seen.append(docs.toPandas())
    return seen


def test_pipeline_equals_brute_force(spark, stages):
    start, clean, lined, unique, mixed, packed = stages
    want_clean, want_lined, want_unique = brute_stages(spark, list(zip(start.doc_id, start.text, strict=True)))
    assert set(clean.doc_id) == set(want_clean)
    assert dict(zip(lined.doc_id, lined.text, strict=True)) == want_lined
    assert set(unique.doc_id) == want_unique and len(unique) == len(want_unique)
    own = tokens.load(tokens.vocabulary_path("word_bpe_49k.json"))
    text, ids = dict(zip(mixed.doc_id, mixed.text, strict=True)), {}
    for i, t in text.items():
        ids[i] = [*own.encode(t, add_special_tokens=False).ids, 1]
    for r in packed.itertuples():
        part = np.asarray(ids[r.doc_id][r.start : r.start + r.length], "<u4")
        assert r.start == 4096 * r.piece and len(part) == r.length and zlib.crc32(part.tobytes()) == r.ids_crc32
    many = collections.Counter(mixed.doc_id)
    assert sum(packed.length) == sum(n * len(ids[i]) for i, n in many.items())
    for _, part in packed.groupby("sequence_id"):
        part = part.sort_values("offset")
        assert part.offset.tolist() == [0, *np.cumsum(part.length)[:-1]] and part.length.sum() <= 4096
    assert packed.sequence_id.nunique() <= 1.05 * sum(packed.length) / 4096 + 1


def test_stages_with_clashing_columns_nulls_and_ties(spark):
    rows = [(i, f"text number {i} of some few words that nobody repeats anywhere {i * 7}", "en", "ab"[i % 2], 60) for i in range(20)]
    rows += [(None, None, None, None, None), (None, "", "en", "a", 0), (3, rows[3][1], "en", "b", 60), (30, "w " * 200_000, "en", None, 400_000)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string, n_chars bigint")
    for name in ("removed", "kept_text", "toxic", "toxicity", "_copies", "_cut", "row", "size", "kept", "digest"):
        docs = docs.withColumn(name, F.lit("clash"))
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        out = stage(spark, docs, DIR)
        assert out.count() >= 20 and (k == 4 or out.columns == list(corpus_pipeline.COLUMNS))


def test_stages(spark, stages):
    names = spark.read.parquet(f"{DIR}/documents.parquet").columns
    start, clean, lined, unique, mixed, packed = stages
    labels = spark.read.parquet(f"{DIR}/labels.parquet").toPandas()
    toxic, good = set(labels.doc_id[labels.toxic == 1]), set(labels.doc_id[labels.toxic == 0])
    assert good & set(start.doc_id) <= set(clean.doc_id)
    assert len(toxic & set(clean.doc_id)) <= 0.5 * len(toxic & set(start.doc_id))
    for frame in (clean, lined, unique, mixed):
        assert list(frame.columns) == names
    text = dict(zip(clean.doc_id, clean.text, strict=True))
    for r in lined.itertuples():
        left = collections.Counter(r.text.split("\n"))
        assert not left - collections.Counter(text[r.doc_id].split("\n")) and r.n_chars == len(r.text)
    assert set(unique.doc_id) <= set(lined.doc_id) and unique.doc_id.is_unique
    copies = collections.Counter(mixed.doc_id)
    assert set(copies) <= set(unique.doc_id) and max(copies.values()) <= 3
    assert collections.Counter(packed.doc_id[packed.piece == 0]) == copies
    assert packed.groupby("sequence_id").length.sum().max() <= 4096


def test_rows_without_or_with_shared_ids(spark):
    word = lambda k, n: " ".join(f"w{k}x{i}" for i in range(n))
    rows = [(None, word(0, 40)), (None, word(1, 30)), (5, word(2, 50)), (5, word(2, 50)), (5, word(2, 50) + " more"), (5, word(3, 60)), (2, word(3, 60)), (6, None), (6, None)]
    rows += [(n, word(n, 20 + n)) for n in range(10, 40)]
    docs = spark.createDataFrame([(i, t, "en", "ab"[n % 2], len(t or "")) for n, (i, t) in enumerate(rows)], "doc_id bigint, text string, lang string, source string, n_chars bigint")
    kept = sorted(str((r["doc_id"], r["text"])) for r in corpus_pipeline.drop_near_duplicates(spark, docs, DIR).collect())
    groups = [r for n, r in enumerate(rows) if n not in (3, 4, 5)]
    more = [r for n, r in enumerate(rows) if n not in (2, 3, 5)]
    assert kept in (sorted(map(str, groups)), sorted(map(str, more)))
    mixed = collections.Counter((r["doc_id"], r["text"], r["source"]) for r in corpus_pipeline.mix_sources(spark, docs, DIR).collect())
    given = collections.Counter((i, t, "ab"[n % 2]) for n, (i, t) in enumerate(rows))
    assert set(mixed) <= set(given) and all(n <= 3 * given[r] for r, n in mixed.items())
    assert any(i is None for i, _, _ in mixed) and any(i == 5 for i, _, _ in mixed)
    words = {s: sum(n * len(t.split()) for (_, t, at), n in mixed.items() if at == s) for s in "ab"}
    for r in corpus_pipeline.mixing.mix(docs).select("source", "target").distinct().collect():
        assert abs(words[r["source"]] - r["target"]) <= 70


def test_empty_table(spark):
    docs = spark.read.parquet(f"{DIR}/documents.parquet").limit(0)
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, docs, DIR).count() == 0
