import random
from binascii import crc32

import corpus_pipeline
from prepscope.llm.common import table


def test_unknown_languages_and_gibberish_go(spark, tmp_path):
    rng = random.Random(12)
    d = str(tmp_path)
    clean = table(spark, "/root/testdata/sf0.01", "documents").collect()
    top = max(r.doc_id for r in clean)
    alphabets = ["abcdefghijklmnopqrstuvwxyz", "".join(map(chr, range(0x430, 0x450))), "".join(map(chr, range(0x4E00, 0x4F00))), "".join(map(chr, range(0x3B1, 0x3C9)))]
    strange = [" ".join("".join(rng.choice(a) for _ in range(rng.randint(2, 9))) for _ in range(n)) for a in alphabets for n in (4, 40, 400) for _ in range(5)]
    rows = [tuple(r) for r in clean] + [(top + 1 + i, t, None, "s", len(t)) for i, t in enumerate(strange)]
    docs = spark.createDataFrame(rows, table(spark, "/root/testdata/sf0.01", "documents").schema)
    kept = {r.doc_id for r in corpus_pipeline.reject_unknown_language(spark, docs, d).select("doc_id").collect()}
    assert not {i for i in kept if i > top}
    held_out = {r.doc_id for r in clean if crc32(str(r.doc_id).encode()) % 4 == 2}
    assert len(held_out) > 200 and held_out <= kept
