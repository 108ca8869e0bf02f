"""The pipeline's stages, one after the other, against plain Python over a whole table."""

import collections

import corpus_pipeline
import test_operators as T
from closure_engine.llm import toxicity
from closure_engine.llm._tokens import public_path

SF = "/root/testdata/sf0.01"


def near_copies(text):
    """The ids that stay: the least of each group that links connect."""
    sets, holders = {i: T.shingles(t) for i, t in text.items()}, collections.defaultdict(list)
    for i, x in sets.items():
        for k in x:
            holders[k].append(i)
    both = collections.Counter((a, b) for x in holders.values() for a in x for b in x if a < b)
    links = [(a, b) for (a, b), n in both.items() if 100 * n >= 80 * (len(sets[a]) + len(sets[b]) - n)]
    root = {i: i for i in text}
    while any(root[a] != root[b] for a, b in links):
        for a, b in links:
            root[a] = root[b] = min(root[a], root[b])
    return {i for i in text if root[i] == i}


def pieces(i, ids):
    """(doc_id, start, length, ids): pieces of 2048, then one for each set bit of the rest."""
    out, at = [], 0
    while at < len(ids):
        size = min(2048, 1 << ((len(ids) - at).bit_length() - 1))
        out.append((i, at, size, tuple(ids[at : at + size])))
        at += size
    return out


def test_stages(spark):
    from tokenizers import Tokenizer

    docs = spark.read.parquet(f"{SF}/documents.parquet")
    bench = spark.read.parquet(f"{SF}/benchmark.parquet").select("item_id", "text").collect()
    text = {r.doc_id: r.text or "" for r in docs.collect()}
    want = []
    # the chain itself is held against single fits in test_operators; here, that its verdicts take effect
    chain = toxicity.fit_chain(docs, toxicity.labelled(spark.read.parquet(f"{SF}/labels.parquet")))
    left = {r.doc_id: text[r.doc_id] for r in toxicity.score(docs, chain).collect() if not r.rejected}
    want.append(left)
    kept = near_copies(left)
    left = {i: t for i, t in left.items() if i in kept}
    want.append(left)
    bad = T.leaked(left.items(), bench)
    left = {i: t for i, t in left.items() if i not in bad}
    want.append(left)
    rows = list(left.items())
    want.append({i: T.sanitised(t, s) for (i, t), s in zip(rows, T.spans_of(rows))})
    assert len(text) > len(want[0]) > len(want[1]) > len(want[2]) and want[2] != want[3]
    out = docs
    for (_, stage), expected in zip(corpus_pipeline.STAGES, want):
        out = stage(spark, out, SF)
        assert out.columns == docs.columns and {r.doc_id: r.text or "" for r in out.collect()} == expected
    tok = Tokenizer.from_file(public_path("word_bpe_49k.json"))
    packed = [p for i, t in want[3].items() for p in pieces(i, [*tok.encode(t, add_special_tokens=False).ids, 1])]
    result = corpus_pipeline.run(spark, SF).collect()
    assert collections.Counter((r.doc_id, r.start, r.length, tuple(r.ids)) for r in result) == collections.Counter(packed)
    assert len({r.sequence_id for r in result}) == len(result) and all(r.offset == 0 for r in result)
