"""The pipeline's stages on the smallest tables, each against its own input."""

import collections
import re

import numpy as np
from pyspark.sql import functions as F
from tokenizers import Tokenizer

import corpus_pipeline
from gridrounds.llm import bestfit_packing, jaccard_join, pii_bootstrap, quality_rules
from tests.llm.test_operators import brute_links, brute_rules, brute_spans, documents, edited, prose


def test_stages(spark, sf, tmp_path):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns, seen = docs.columns, {}
    for name, stage in corpus_pipeline.STAGES:
        before = docs
        stage(spark, docs, sf).write.parquet(str(tmp_path / name))
        docs = spark.read.parquet(str(tmp_path / name))
        seen[name] = (before, docs)
        if name != "bestfit_packing":
            assert docs.columns == columns
    before, after = seen["quality_rules"]
    assert {r.doc_id for r in after.collect()} == {r.doc_id for r in quality_rules.quality_rules(before).filter("kept").collect()}
    before, after = seen["quality_classifier"]
    labels = spark.read.parquet(f"{sf}/labels.parquet")
    good = {r.doc_id for r in before.join(labels, "doc_id").filter("quality = 1").collect()}
    kept = {r.doc_id for r in after.collect()}
    assert len(good & kept) >= 0.95 * len(good)
    before, after = seen["jaccard_join"]
    rows = jaccard_join.jaccard_join(before).collect()
    assert sorted(r.doc_id for r in after.collect()) == sorted({r.class_id for r in rows})
    before, after = seen["pii"]
    assert after.count() == before.count()
    left = pii_bootstrap.find_personal_data(after).filter("n_email + n_ip + n_card + n_phone > 0")
    assert left.count() == 0 and after.filter("n_chars <> length(text)").count() == 0
    before, after = seen["bestfit_packing"]
    assert {r.doc_id for r in after.collect()} == {r.doc_id for r in before.collect()}


def test_stages_by_brute_force(spark, sf):
    """Rules, near duplicates, personal data and packing against plain loops over the same rows, ids null and repeated."""
    stages = dict(corpus_pipeline.STAGES)
    given = [r.text for r in spark.read.parquet(f"{sf}/documents.parquet").orderBy("doc_id").collect()]
    base = prose(120, 5)
    texts = given + [edited(base, k % 6, k) for k in range(40)] + [None, "", base + " mail x@y.org or +49 30 1234567 at 10.0.0.1"]
    docs = documents(spark, texts).withColumn("doc_id", F.when(F.col("doc_id") % 9 != 0, F.col("doc_id") % 180))

    def rejected(text):
        n, _, _, _, again, covered, longest = brute_rules(text)
        return n < 50 or 100 * again > 50 * n or covered > 0.3 * n or longest > 100

    pairs = lambda df: collections.Counter((r.doc_id, r.text) for r in df.collect())
    short = docs.filter("text is null or length(text) < 4000")  # the loops are cubic
    kept = stages["quality_rules"](spark, short, sf)
    assert pairs(kept) == collections.Counter({k: n for k, n in pairs(short).items() if not rejected(k[1])})

    rows = [(r.doc_id, r.text) for r in kept.collect()]
    _, root = brute_links([t for _, t in rows])
    left = pairs(stages["jaccard_join"](spark, kept, sf))
    assert not left - collections.Counter(rows)
    classes = collections.defaultdict(set)
    for (i, t), k in zip(rows, root):
        classes[k].add((i, t))
    assert sum(left.values()) == len(classes) and all(sum(left[x] for x in have) == 1 for have in classes.values())

    masked = {r.doc_id: r.text for r in stages["pii"](spark, documents(spark, texts), sf).collect()}
    for i, text in enumerate(texts):
        spans = sorted((int(a), int(b), kind) for kind, a, b in (s.split(":") for s in brute_spans(text)))
        at, out = 0, []
        for a, b, kind in spans:
            if a >= at:
                out += [text[at:a], f"<{kind.upper()}>"]
            at = max(at, b)
        plain = None if text is None else "".join(out) + text[at:]
        assert masked[i] == plain or plain is not None and "<IDENTIFIER>" in masked[i] and re.fullmatch(re.escape(masked[i]).replace("<IDENTIFIER>", r"[A-Za-z0-9+/_.@-]+"), plain)

    library = Tokenizer.from_file(bestfit_packing.tokenizer_path("byte_bpe_50k.json"))
    sizes = [len(library.encode(t or "", add_special_tokens=False).ids) + 1 for t in texts]
    packed = stages["bestfit_packing"](spark, documents(spark, texts), sf).collect()
    held = collections.Counter()
    for r in packed:
        held[r.doc_id] += r.length
    assert held == {i: n for i, n in enumerate(sizes)} and len({r.sequence_id for r in packed}) <= np.ceil(sum(sizes) / 2048) * 1.02 + 1


def test_run(spark, sf):
    assert corpus_pipeline.run(spark, sf).columns == ["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"]
    assert [name for name, _ in corpus_pipeline.STAGES] == ["quality_rules", "quality_classifier", "jaccard_join", "pii", "bestfit_packing"]
