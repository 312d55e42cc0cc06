"""The pipeline's stages on a small corpus with planted cases."""

import random
import re
import sys
import zlib
from pathlib import Path

import numpy as np

import corpus_pipeline
from tierules.llm import pii, tokens, toxicity

sys.path.insert(0, str(Path(__file__).parent))
from tests_support import invented, planted


def write(spark, tmp_path, docs, labels, bench):
    spark.createDataFrame(docs, "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    spark.createDataFrame(bench, "item_id string, text string").write.parquet(f"{tmp_path}/benchmark.parquet")


def test_stages(spark, tmp_path):
    rng = random.Random(1)
    docs, labels, bench, expect = planted(rng)
    write(spark, tmp_path, docs, labels, bench)
    df = spark.read.parquet(f"{tmp_path}/documents.parquet")
    columns = df.columns
    left = []
    for name, stage in corpus_pipeline.STAGES:
        df = stage(spark, df, str(tmp_path))
        if name != "packing":
            assert df.columns == columns
            df.write.parquet(f"{tmp_path}/{name}")
            df = spark.read.parquet(f"{tmp_path}/{name}")
            left.append({r["doc_id"] for r in df.select("doc_id").collect()})
    assert not left[0] & expect["toxic"] and len(expect["clean"] - left[0]) <= 2
    assert not left[1] & expect["copies"] and left[1] >= left[0] - expect["copies"] - expect["near"]
    assert not left[2] & expect["contaminated"] and left[3] == left[2]
    text = {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{tmp_path}/personal_data").collect()}
    assert all("4539148803436467" not in t for t in text.values() if t)
    assert {r["doc_id"] for r in df.collect()} == left[3]
    assert invented(rng, 1)


def test_run_equals_brute_force(spark, tmp_path):
    rng = random.Random(5)
    docs, labels, bench, _ = planted(rng)
    base = docs[5][1].split()
    for i in range(400, 420):
        w = list(base)
        w[rng.randrange(len(w))] = "changed"
        docs.append((i, " ".join(w), None, "s", None))
    docs += [(420, None, None, None, None), (421, "", "en", "s", 0), (422, "", "en", "s", 0), (423, "call +1 (555) 123-4567 " + invented(rng, 30), "en", "s", 1), (424, invented(rng, 3000), "en", "s", 1)]
    write(spark, tmp_path, docs, labels, bench)
    read = spark.read.parquet
    model = toxicity.fit(read(f"{tmp_path}/documents.parquet"), read(f"{tmp_path}/labels.parquet"))
    left = {d[0]: d[1] for d in docs if model.scores([d[1] or ""])[0] < toxicity.THRESHOLD}

    def words(t, pattern):
        return re.findall(pattern, (t or "").translate({c: c + 32 for c in range(65, 91)}))

    sets = {}
    for i, t in left.items():
        w = words(t, r"[^\x20\x09-\x0D]+")
        sets[i] = {tuple(w[k : k + 5]) for k in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())
    label = {i: i for i in left}
    for i in sorted(left):
        for j in sorted(left):
            both = len(sets[i] & sets[j])
            if j < i and both and 100 * both >= 75 * len(sets[i] | sets[j]) and label[i] != label[j]:
                low, high = sorted((label[i], label[j]))
                label = {k: low if x == high else x for k, x in label.items()}
    left = {i: t for i, t in left.items() if label[i] == i}
    alnum = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
    item = words(bench[0][1], alnum)
    windows = {tuple(item[k : k + 13]) for k in range(len(item) - 12)}
    for i, t in list(left.items()):
        w = words(t, alnum)
        hit = {p for k in range(len(w) - 12) if tuple(w[k : k + 13]) in windows for p in range(k, k + 13)}
        if hit and 20 * len(hit) >= len(w):
            del left[i]
    assert 310 not in left and 424 in left and {420, 421, 422} <= set(left)
    personal = {i for i in left if re.search(r"\d{4}", left[i] or "")}
    assert personal == {311, 423}
    changed = spark.createDataFrame([(i, left[i]) for i in personal], "doc_id long, text string")
    left |= {r["doc_id"]: r["text"] for r in pii.pseudonymize(changed, pii.session_key(spark)).collect()}
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(tokens.tokenizer_path())
    want = set()
    for i, t in left.items():
        ids = np.asarray([*library.encode(t or "", add_special_tokens=False).ids, 2], "<u4")
        first = len(ids) % 1024 or 1024
        cuts = [0, *range(first, len(ids), 1024), len(ids)] if len(ids) > 1024 else [0, len(ids)]
        want |= {(i, k, a, b - a, zlib.crc32(ids[a:b].tobytes())) for k, (a, b) in enumerate(zip(cuts, cuts[1:]))}
    rows = corpus_pipeline.run(spark, str(tmp_path)).collect()
    assert len(rows) == len(want) and {(r["doc_id"], r["piece"], r["start"], r["length"], r["ids_crc32"]) for r in rows} == want
    places = {}
    for r in rows:
        places.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for parts in places.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= 1024
    assert len(places) <= -(-sum(r["length"] for r in rows) // 1024) * 1.05 + 1
