"""The pipeline's stages chained as the driver chains them, against brute force on planted cases."""

import random

import corpus_pipeline
from test_operators import classes_of, removed, spans_of

COMMON = "the of and to a in is that it for was on with as by be this are at from".split()


def prose(seed, n):
    """Words as unevenly frequent as in prose: common ones by rank, and many that are rare."""
    rng = random.Random(seed)
    return " ".join(rng.choices(COMMON, [1 / (r + 1) for r in range(len(COMMON))])[0] if rng.random() < 0.4 else "".join(rng.choices("aeinorstl", k=rng.randint(4, 9))) for _ in range(n)) + "."


def test_stages(spark, tmp_path):
    texts = {i: prose(i, 120) for i in range(10)}
    texts[10] = prose(3, 120) + " one more word"  # near copy
    texts[11] = prose(4, 120)  # exact copy
    texts[12] = prose(50, 60) + " " + " ".join(prose(5, 120).split()[:70])  # shared passage
    texts[13] = "short"
    texts[14] = " ".join(w + "###" for w in prose(60, 100).split())
    texts[15] = prose(61, 90) + " write to jane.doe@example.com or +1 555 123 4567"
    docs = spark.createDataFrame([(i, t, "en", "s", len(t)) for i, t in texts.items()], "doc_id long, text string, lang string, source string, n_chars long")
    docs.write.parquet(str(tmp_path / "documents.parquet"))
    now, seen = docs, []
    for k, (name, step) in enumerate(corpus_pipeline.STAGES):
        step(spark, now, str(tmp_path)).write.parquet(str(tmp_path / f"s{k}"))
        now = spark.read.parquet(str(tmp_path / f"s{k}"))
        seen.append({r["doc_id"]: r for r in now.collect()})
        if k < 4:
            assert now.columns == docs.columns, name
    good = {i: t for i, t in texts.items() if i not in (13, 14)}
    assert set(seen[0]) == set(good)
    kept = {i: t for i, t in good.items() if classes_of(good, 5)[i] == i}
    assert set(seen[1]) == set(kept) == set(good) - {10, 11}
    cut = removed(kept, 50)
    assert {i: seen[2][i]["text"] for i in kept} == {i: (cut[i][2] if cut[i][1] else t) for i, t in kept.items()} and cut[12][1] == 70
    assert not spans_of(seen[3][15]["text"]) and "[EMAIL]" in seen[3][15]["text"] and "[PHONE]" in seen[3][15]["text"]
    assert all(seen[3][i]["text"] == seen[2][i]["text"] for i in kept if i != 15)
    assert set(seen[4]) == set(kept)
    whole = corpus_pipeline.run(spark, str(tmp_path)).collect()
    key = lambda r: (r["doc_id"], r["piece"], r["start"], r["length"], r["ids_crc32"])
    assert sorted(map(key, whole)) == sorted(map(key, now.collect()))
