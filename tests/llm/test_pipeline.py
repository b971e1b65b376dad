"""The pipeline's rows against stages worked out one by one in plain Python."""

import hashlib
import re

import corpus_pipeline
from bgpmat.llm import byte_bpe, secrets_scan

SF = "/root/testdata/sf0.001"


def test_pipeline(spark):
    from bgpmat.llm.quality_rules import judge

    docs = spark.read.parquet(f"{SF}/documents.parquet")
    kept = {r["doc_id"]: r["text"] for r in judge(docs).where("kept").collect()}
    low = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")

    def shingles(t):
        w = re.findall(r"[^\x20\x09-\x0D]+", t.translate(low))
        return set(zip(*(w[k:] for k in range(5)), strict=False))

    sets, group = {i: shingles(t) for i, t in kept.items()}, {i: i for i in kept}
    ids = sorted(kept)
    for x, a in enumerate(ids):
        for b in ids[x + 1 :]:
            both = len(sets[a] & sets[b])
            if both and 100 * both >= 75 * (len(sets[a]) + len(sets[b]) - both):
                old, new = max(group[a], group[b]), min(group[a], group[b])
                group = {i: new if g == old else g for i, g in group.items()}
    kept = {i: t for i, t in kept.items() if group[i] == i}
    words = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", t.translate(low))
    windows = {tuple(w[k : k + 10]) for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect() for w in [words(r["text"])] for k in range(max(1, len(w) - 9))}
    kept = {i: t for i, t in kept.items() if not any(tuple(w[k : k + n]) in windows for w in [words(t)] for n in {len(x) for x in windows} for k in range(len(w) - n + 1))}
    own = byte_bpe.production_codec()
    expected = {}
    for i, t in kept.items():
        clean = secrets_scan.redacted(t, secrets_scan.all_spans(t))
        expected[i] = (own.encode(clean), hashlib.sha256(clean.encode()).hexdigest())
    got = {r["doc_id"]: (r["ids"], r["decoded_sha256"]) for r in corpus_pipeline.run(spark, SF).collect()}
    assert got == expected
