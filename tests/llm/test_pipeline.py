"""The pipeline against a plain version of each stage's rules on the small tables."""

import zlib
from collections import Counter

import numpy as np
from tokenizers import Tokenizer

import corpus_pipeline
from polygram.llm import mixing, neardup, quality

from .test_operators import PATH, WORDS, brute_groups


def test_stages(spark, small_dir):
    docs = spark.read.parquet(f"{small_dir}/documents.parquet")
    good = corpus_pipeline.keep_good(spark, docs, small_dir).persist()
    assert {r.doc_id for r in good.collect()} == {r.doc_id for r in quality.judge(docs).where("kept").collect()}
    texts = sorted((r.doc_id, r.text) for r in good.select("doc_id", "text").collect())
    groups, _ = brute_groups([t for _, t in texts], 5, 80)
    unique = corpus_pipeline.drop_near_copies(spark, good, small_dir).persist()
    assert sorted(r.doc_id for r in unique.collect()) == sorted({texts[i][0] for i in groups})
    mixed = corpus_pipeline.mix_sources(spark, unique, small_dir)
    assert mixed.columns == docs.columns == good.columns == unique.columns
    times = {r.doc_id: r.times for r in mixing.mix(unique).collect() if r.times}
    assert Counter(r.doc_id for r in mixed.collect()) == times
    pieces, sequences = Counter(), {}
    for r in corpus_pipeline.pack_sequences(spark, mixed, small_dir).collect():
        pieces[r.doc_id, r.start, r.length, r.ids_crc32, r.doc_tokens] += 1
        sequences.setdefault(r.sequence_id, []).append((r.offset, r.length))
    bodies = dict(texts)
    ids = {i: [*e.ids, 1] for i, e in zip(times, Tokenizer.from_file(PATH).encode_batch([bodies[i] for i in times], add_special_tokens=False), strict=True)}
    reach = Counter()
    for (i, start, length, crc, n), k in pieces.items():
        assert k == times[i] and n == len(ids[i]) and crc == zlib.crc32(np.array(ids[i][start : start + length], "<u4").tobytes())
        reach[i] += length
    assert reach == {i: len(x) for i, x in ids.items()}
    for held in sequences.values():
        held.sort()
        assert [o for o, _ in held] == [sum(n for _, n in held[:k]) for k in range(len(held))] and sum(held[-1]) <= 2048
    assert neardup.near_duplicates(unique).where("NOT kept").count() == 0


def test_stages_on_odd_rows(spark, small_dir):
    long = " ".join(f"the {a} of {b} and" for a, b in zip(WORDS * 40, WORDS[7:] * 40, strict=False))
    good = " ".join(f"the {a} of {b} in" for a, b in zip(WORDS[:80], WORDS[90:170], strict=True)) + "."
    rows = [(1, good, "a", 5, "x"), (1, good, "a", 5, "x"), (2, good, None, 6, "y"), (None, good, "a", 7, "z"), (None, long, "b", 8, "w"), (3, None, "a", 9, "v"), (4, "", None, 1, "u"), (5, " \n ", "b", 2, "t"), (6, long, None, 3, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string, size long, target string")
    plain = lambda df: sorted(map(tuple, df.collect()), key=repr)
    kept = corpus_pipeline.keep_good(spark, docs, small_dir)
    assert kept.columns == docs.columns and set(plain(kept)) <= set(rows) and not any(r[0] in (3, 4, 5) for r in plain(kept))
    unique = corpus_pipeline.drop_near_copies(spark, docs, small_dir)
    assert plain(unique) == sorted([rows[0], rows[1], rows[5], rows[6], rows[7], rows[8]], key=repr)
    mixed = corpus_pipeline.mix_sources(spark, docs, small_dir)
    assert mixed.columns == docs.columns and set(plain(mixed)) <= set(rows) and max(Counter(plain(mixed)).values()) <= 4
    packed = plain(corpus_pipeline.pack_sequences(spark, docs, small_dir).groupBy("doc_id").agg({"length": "sum"}))
    lengths = {t: len(e.ids) + 1 for t in (good, long) for e in [Tokenizer.from_file(PATH).encode(t, add_special_tokens=False)]}
    assert dict(packed) == {1: 2 * lengths[good], 2: lengths[good], None: lengths[good] + lengths[long], 3: 1, 4: 1, 5: 1, 6: lengths[long]}
    for name, stage in corpus_pipeline.STAGES:
        none = stage(spark, docs.limit(0), small_dir)
        assert plain(none) == [] and (name == "pack" or none.columns == docs.columns)
