"""The whole pipeline over a small folder of tables, stage by stage against what each stage's input says."""

import random

import numpy as np

import corpus_pipeline
from closegroups.llm import decontam, neardup, packing, substrings

from .test_operators import prose


def test_stages_and_run(spark, tmp_path):
    rng = random.Random(21)
    rows = [(i, prose(rng, 120)) for i in range(60)]
    for i in range(0, 60, 6):
        rows[i] = (i, rows[i][1] + " you idiot. " + prose(rng, 5))
    passage = prose(rng, 80)
    rows += [(100 + i, f"{prose(rng, 60)} {passage} {prose(rng, 60)}") for i in range(4)]
    rows += [(200, rows[1][1]), (201, rows[2][1] + " tail"), (202, prose(rng, 30) + " " + "q1 q2 q3 q4 q5 q6 q7 q8 q9 q10 q11" + " " + prose(rng, 30)), (203, None), (204, "")]
    sf = f"file://{tmp_path}"
    docs = spark.createDataFrame([(i, t, "en", f"s{i % 3}", len(t or "")) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    docs.write.parquet(f"{sf}/documents.parquet")
    spark.createDataFrame([(i, 1, int(i % 6 == 0)) for i in range(60)], "doc_id long, quality int, toxic int").write.parquet(f"{sf}/labels.parquet")
    spark.createDataFrame([(1, "q1 q2 q3 q4 q5 q6 q7 q8 q9 q10 q11")], "item_id long, text string").write.parquet(f"{sf}/benchmark.parquet")

    now, seen = docs, {}
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, now, sf)
        path = f"{sf}/out-{name}"
        out.write.parquet(path)
        now = spark.read.parquet(path)
        seen[name] = now.collect()
        if name != "packing":
            assert now.columns == docs.columns
    texts = {n: {r.doc_id: r.text for r in own} for n, own in seen.items() if n != "packing"}
    assert set(texts["toxicity"]) == {i for i, _ in rows} - set(range(0, 60, 6))
    assert set(texts["near_duplicates"]) == set(texts["toxicity"]) - {200, 201, 204}
    assert set(texts["substrings"]) == set(texts["near_duplicates"])
    for i, t in texts["substrings"].items():
        cut = i in (101, 102, 103)
        assert (passage in (t or "")) == (i == 100) and (t != texts["near_duplicates"][i]) == cut
        assert not cut or len(substrings.words_of(t)) == 120
    assert set(texts["decontamination"]) == set(texts["substrings"]) - {202}
    assert decontam.windows_of([("1", "a b")]) and neardup.similarity([1], [1]) == 1.0
    encoder = packing.Encoder()
    for i, t in texts["decontamination"].items():
        own = sorted((p for p in seen["packing"] if p.doc_id == i), key=lambda p: p.start)
        assert np.frombuffer(b"".join(bytes(p.ids) for p in own), "<u4").tolist() == encoder.ids(t or "").tolist()
    whole = corpus_pipeline.run(spark, sf).collect()
    assert sorted((p.doc_id, p.start, p.length) for p in whole)[0][0] == 1 and sum(p.length for p in whole) == sum(p.length for p in seen["packing"])
