"""Every operator against brute force on a small table with odd rows, and on an empty one."""

import collections
import hashlib
import random
import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from closure_engine.llm import decontamination, fm_dedup, lm_scoring, ngram_join, packing, pii, quality_rules, suffix_dedup, token_files, toxicity
from closure_engine.llm._tokens import public_path

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, _text string, key long, cls string"
WORDS = [f"w{k}" for k in range(60)] + ["Élan", "ñandú", "it's", "a.b@c.org", "10.0.0.1", "+1 (743) 555-3824", "4111 1111 1111 1111", "300.1.1.1", "$$$"]


@pytest.fixture(scope="module")
def rows():
    rng = random.Random(11)
    base = [" ".join(rng.choice(WORDS) for _ in range(rng.randrange(1, 160))) for _ in range(30)]
    shared = " ".join(f"s{k}" for k in range(70))
    texts = [*base, *base[:6], None, "", " \n\t ", "one two", "One  two", "x" * 500, "ab" * 300, base[3] + "\n" + shared + "\n" + base[4], shared, shared + " end", "  " + shared, "line one two\n\nline one two\nline one two", "a　b c", "\x1c a \x1d  b", base[7] + " " + "7" * 3000, base[8].replace("w5", "q5"), " ".join(["p q r"] * 60), (base[9] + " ") * 40]
    ids = list(range(100, 100 + len(texts)))
    out = [(i, t, "en", "s", 1, "clash", 7, "clash") for i, t in zip(ids, texts)]
    return out + [out[2], (None, base[5], None, None, None, None, None, None)]


@pytest.fixture(scope="module")
def docs(spark, rows):
    return spark.createDataFrame(rows, SCHEMA).repartition(3).cache()


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def words(t):
    return re.findall(r"[^\x20\x09-\x0D]+", t or "")


def table(df, key="doc_id"):
    out = collections.defaultdict(list)
    for r in df.collect():
        out[r[key]].append(r)
    return out


def luhn(x):
    return sum(int(c) if i % 2 == 0 else sum(divmod(2 * int(c), 10)) for i, c in enumerate(reversed(x))) % 10 == 0


def base_spans(t):
    kinds = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}
    out = []
    for k, (kind, p) in enumerate(kinds.items()):
        for m in re.finditer(p, t or ""):
            n = re.sub("[^0-9]", "", m[0])
            if {"email": True, "ip": kind != "ip" or all(int(x) <= 255 for x in m[0].split(".")), "card": 14 <= len(n) <= 19 and luhn(n), "phone": 10 <= len(n) <= 15}[kind]:
                out.append((m.start(), k, m.end(), kind))
    return sorted(out)


def test_pii(docs, rows, empty):
    got = table(pii.find(docs))
    for r in rows:
        spans = base_spans(r[1])
        text = ",".join(f"{k}:{a}:{z}" for a, _, z, k in spans)
        for g in got[r[0]]:
            assert g.base_sha256 == hashlib.sha256(text.encode()).hexdigest()
            assert set(text.split(",")) - {""} <= set(g.spans.split(","))
    clean = pii.sanitise(docs)
    assert clean.columns == docs.columns and clean.count() == len(rows)
    texts = {r.doc_id: r.text for r in clean.collect()}
    for r in rows:
        if r[1] and "term" not in got[r[0]][0].spans:
            out, at = "", 0
            for start, _, stop, kind in base_spans(r[1]):
                out += (r[1][at:start] + f"[{kind.upper()}]") if start >= at else ""
                at = max(at, stop)
            assert texts[r[0]] == out + r[1][at:]
    assert pii.find(empty).count() == 0 and pii.sanitise(empty).count() == 0


def spans_of(rows):
    """All spans (start, kind number, stop, kind, what stands for it) of each text by the
    definition: documents counted one by one."""
    import regex

    term = regex.compile(r"[\p{L}\p{N}]{4,}")
    texts = [t or "" for _, t in rows]
    terms = [set(term.findall(t.lower())) for t in texts]
    ents = [{t[a:z].lower() for a, _, z, _ in base_spans(t)} for t in texts]
    n_term, n_ent, both = (collections.Counter() for _ in range(3))
    for ts, es in zip(terms, ents):
        n_term.update(ts)
        n_ent.update(es)
        both.update((e, t) for e in es for t in ts)
    out = []
    for text, es in zip(texts, ents):
        base = base_spans(text)
        spans = [(a, k, z, kind, f"[{kind.upper()}]") for a, k, z, kind in base]
        for m in term.finditer(text) if es else ():
            t, most = m[0].lower(), -1.0
            for e in es:
                known = np.log(len(texts) / n_ent[e])
                most = max(most, (np.log(both[e, t] / (n_term[t] + 1.0)) + known) / known if known > 0 else 0.0)
            if most >= 0.85 and not any(a < m.end() and z > m.start() for a, _, z, _ in base):
                form = "NUMBER" if regex.fullmatch(r"\p{N}+", m[0]) else "CODE" if regex.search(r"\p{N}", m[0]) else "NAME" if regex.match(r"\p{Lu}", m[0]) else "TERM"
                spans.append((m.start(), 4, m.end(), "term", "" if most >= 0.95 else f"[{form}]"))
        out.append(sorted(spans))
    return out


def disclosed(rows):
    return [",".join(f"{kind}:{a}:{z}" for a, _, z, kind, _ in x) for x in spans_of(rows)]


def sanitised(text, spans):
    out, at = "", 0
    for a, _, z, _, instead in spans:
        out += text[at:a] + instead if a >= at else ""
        at = max(at, z)
    return out + text[at:]


@pytest.mark.parametrize("table_", ["odd", "sf0.001"])
def test_pii_terms_are_those_that_disclose(spark, docs, rows, table_):
    if table_ != "odd":
        docs = spark.read.parquet(f"/root/testdata/{table_}/documents.parquet").withColumnRenamed("lang", "spans")
    own = [(r.doc_id, r.text) for r in docs.collect()]
    want = collections.defaultdict(list)
    for (i, _), spans in zip(own, disclosed(own)):
        want[i].append(spans)
    got = collections.defaultdict(list)
    found = pii.find(docs).collect()
    for r in found:
        got[r.doc_id].append(r.spans)
        assert r.n_term == r.spans.count("term:") and r.n_spans == len(r.spans.split(",")) - (not r.spans)
    assert {i: sorted(x) for i, x in got.items()} == {i: sorted(x) for i, x in want.items()}
    assert sum(r.n_term for r in found) > 0
    texts = collections.defaultdict(list)
    for (i, t), s in zip(own, spans_of(own)):
        texts[i].append(t if t is None else sanitised(t, s))
        assert s or texts[i][-1] == t
    clean = collections.defaultdict(list)
    for r in pii.sanitise(docs).collect():
        clean[r.doc_id].append(r.text)
    assert {i: sorted(x, key=str) for i, x in clean.items()} == {i: sorted(x, key=str) for i, x in texts.items()}


def test_pii_classes_and_removal(spark):
    held = [(k, f"mail ann@b.org from Zanzibar {'other' if k % 2 else 'thing'} filler", *[None] * 6) for k in range(6)]
    held += [(50, "call +1 (743) 555-3824 filler Kinshasa code a12b3 or 90210 thing lonely", *[None] * 6)]
    rest = [(100 + k, "filler other thing and plain words", *[None] * 6) for k in range(200)]
    df = spark.createDataFrame(held + rest, SCHEMA)
    got = {r.doc_id: r.text for r in pii.sanitise(df).collect()}
    assert got[0] == " [EMAIL]   thing filler"
    assert got[50] == "[TERM] [PHONE] filler [NAME] [TERM] [CODE] or [NUMBER] thing [TERM]"
    assert all(got[r[0]] == r[1] for r in rest)
    loose = {r.doc_id: r.text for r in pii.sanitise(df, remove=0.97).collect()}
    assert loose[0] == "[TERM] [EMAIL] [TERM] [NAME] thing filler" and loose[50] == got[50]


def shingles(t):
    w = words(lower(t))
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())


@pytest.mark.parametrize("group", [50, 3])
def test_ngram_join(spark, rows, empty, monkeypatch, group):
    monkeypatch.setattr(ngram_join, "GROUP", group)
    rng = random.Random(4)
    base = [f"g{k}" for k in range(120)]
    near = [(900 + k, " ".join(w if rng.random() > 0.018 else f"z{rng.random()}" for w in base), *[None] * 6) for k in range(30)]
    all_ = [r for r in rows if r[0] is not None] + near
    sets = {r[0]: shingles(r[1]) for r in all_}
    root = {i: i for i in sets}
    for _ in range(40):
        for a in sets:
            for b in sets:
                both = len(sets[a] & sets[b])
                if both and 100 * both >= 80 * (len(sets[a]) + len(sets[b]) - both):
                    root[a] = root[b] = min(root[a], root[b])
        if all(root[root[i]] == root[i] for i in root):
            break
    got = table(ngram_join.link(spark.createDataFrame(all_, SCHEMA)))
    for i in sets:
        assert all((g.n_shingles, g.component_id) == (len(sets[i]), root[i]) for g in got[i])
    assert ngram_join.link(empty).count() == 0


def test_sets_beyond_memory_are_sent(spark):
    import pyarrow as pa

    texts = [f"t{k}" for k in range((1 << 20) + 50)]
    names = [c.tobytes() for _, key, _, first in ngram_join._sets(pa.RecordBatch.from_pydict({"_text": texts}), 5) for c in ngram_join._classes(key, first)]
    own = spark.createDataFrame(pa.table({"_text": texts})).coalesce(1)
    assert ngram_join._fetch(own, spark.createDataFrame(pa.table({"cls": pa.array(names, pa.binary())})), 5).count() == len(set(names)) == len(texts)


def test_decontamination(spark, empty):
    rng = random.Random(3)
    item = " ".join(f"b{rng.randrange(400)}" for _ in range(40))
    edited = " ".join(w if k % 9 else "edit" for k, w in enumerate(item.split()))
    texts = [f"x y z {item} u v", f"head {edited} tail", "nothing of it here", None, "", item.upper().replace(" ", ", ")]
    docs = spark.createDataFrame([(k, t, *[None] * 6) for k, t in enumerate(texts)], SCHEMA)
    bench = spark.createDataFrame([(7, item), (8, None), (9, ""), (7, item)], "item_id long, text string")
    assert {r.doc_id for r in decontamination.contaminated(docs, bench).collect()} == {0, 1, 5}
    assert decontamination.contaminated(empty, bench).count() == 0 and decontamination.contaminated(docs, bench.limit(0)).count() == 0
    assert {r.doc_id for r in decontamination.clean(docs, bench, block_words=10).collect()} == {2, 3, 4}


def local(a, b):
    """Best Smith-Waterman score of two word lists, a cell at a time."""
    above, best = [0] * (len(b) + 1), 0
    for x in a:
        here = [0]
        for j, y in enumerate(b, 1):
            here.append(max(0, above[j - 1] + (2 if x == y else -1), above[j] - 1, here[j - 1] - 1))
        above, best = here, max(best, max(here))
    return best


def leaked(docs_, bench):
    """doc_id: (number of items, best item and its similarity). Every document with every item whose
    4-grams it shares, aligned over the whole text. The operator's windows hold all of an item around a
    seed, so their best score is that of the whole text or of a part without a seed, which stays
    under the threshold."""
    runs = lambda t: re.findall(r"[^\x00-\x2f\x3a-\x40\x5b-\x60\x7b-\x7f]+", lower(t))
    items = {i: runs(t) for i, t in bench}
    seeds = collections.defaultdict(set)
    for i, w in items.items():
        for k in range(len(w) - min(4, len(w)) + 1):
            seeds[tuple(w[k : k + 4])].add(i)
    out = {}
    for doc, text in docs_:
        w = runs(text)
        near = set().union(*(seeds.get(tuple(w[k : k + n]), ()) for n in range(1, 5) for k in range(len(w) - n + 1)))
        found = {i: local(items[i], w) / (2 * len(items[i])) for i in near}
        found = {i: s for i, s in found.items() if s >= decontamination.THRESHOLD}
        if found:
            out[doc] = (len(found), max(found.items(), key=lambda x: (x[1], -x[0])))
    return out


def test_decontamination_of_whole_tables(spark):
    folder = "/root/testdata/sf0.01"
    docs_, bench = spark.read.parquet(f"{folder}/documents.parquet"), spark.read.parquet(f"{folder}/benchmark.parquet").select("item_id", "text")
    want = leaked([(r.doc_id, r.text) for r in docs_.collect()], bench.collect())
    got = {r.doc_id: (r.n_items, (r.best_item, r.similarity)) for r in decontamination.contaminated(docs_, bench).collect()}
    assert want and got == want


def test_items_that_tie(spark):
    item = " ".join(f"b{k}" for k in range(12))
    bench = spark.createDataFrame([(9, item), (4, item), (6, "b0 b1 b2 b3")], "item_id long, text string")
    got = decontamination.contaminated(spark.createDataFrame([(1, item)], "doc_id long, text string"), bench).first()
    assert (got.n_items, got.best_item, got.similarity, got["items"]) == (3, 4, 1.0, "4,6,9")


def test_blocks_of_items_with_ties(spark):
    """However the items are dealt to blocks, ties keep their order and every item counts once."""
    item = " ".join(f"b{k}" for k in range(12))
    bench = spark.createDataFrame([(k, item) for k in (9, 4, 7, 4)], "item_id long, text string")
    docs_ = spark.createDataFrame([(1, f"x {item} y"), (2, "other")], "doc_id long, text string")
    for block_words in (1, 13, 24, 10**6):
        got = decontamination.contaminated(docs_, bench, block_words=block_words).collect()
        assert [(r.doc_id, r.n_items, r.best_item, r["items"]) for r in got] == [(1, 3, 4, "4,7,9")]


def test_edited_copies_of_a_common_item(spark):
    item = [f"b{k}" for k in range(39)]
    edited = [w if k % 6 != 5 else f"edit{k}" for k, w in enumerate(item)]
    texts = [f"t{k} u {' '.join(edited)} v" for k in range(60)] + [f"t{k} u {' '.join(item)} v" for k in range(10)] + ["b1 b2 b3 b4 alone"]
    docs = spark.createDataFrame([(k, t, *[None] * 6) for k, t in enumerate(texts)], SCHEMA)
    bench = spark.createDataFrame([(1, " ".join(item))], "item_id long, text string")
    assert {r.doc_id for r in decontamination.contaminated(docs, bench).collect()} == set(range(70))


def test_alignment_is_smith_waterman():
    rng = random.Random(1)
    for _ in range(20):
        a, b = ([rng.randrange(1, 5) for _ in range(rng.randrange(1, 12))] for _ in range(2))
        table_ = np.zeros((len(a) + 1, len(b) + 1), int)
        for i, x in enumerate(a, 1):
            for j, y in enumerate(b, 1):
                table_[i, j] = max(0, table_[i - 1, j - 1] + (2 if x == y else -1), table_[i - 1, j] - 1, table_[i, j - 1] - 1)
        assert decontamination.align(np.array(a), np.array([b]))[0][0] == table_.max()


def labels(spark, rows):
    return spark.createDataFrame([(r[0], k % 3 > 0, 0) for k, r in enumerate(rows) if r[0]] + [(None, True, 1), (100, None, None)], "doc_id long, q boolean, toxic int").select("doc_id", F.col("q").cast("int").alias("quality"), "toxic")


def models(corpus, trusted, prior=8.0):
    """The loss of a text's words under the background and the target, from counts in plain Python."""
    one, two = [collections.Counter(), collections.Counter()], [collections.Counter(), collections.Counter()]
    for i, t in corpus:
        w = words(lower(t))
        for k in [0] + [1] * (i in trusted):
            one[k].update(w)
            two[k].update(zip(w, w[1:]))
    total, different = [sum(x.values()) for x in one], len(one[0])

    def loss(t, k):
        w, out = words(lower(t)), []
        if not total[1]:
            k = 0
        for i, x in enumerate(w):
            p = (one[0][x] + 1) / (total[0] + different + 1)
            if k:
                m = prior * (different + 1) ** 0.5
                p = (one[1][x] + m * p) / (total[1] + m)
            if i:
                p = (two[k][w[i - 1], x] + prior * p) / (one[k][w[i - 1]] + prior)
            out.append(-np.log(p))
        return np.mean(out) if out else 0.0

    return loss


def lower(t):
    return re.sub("[A-Z]", lambda m: m[0].lower(), t or "")


def same_scores(got, rows, loss):
    assert sum(map(len, got.values())) == len(rows)
    for r in rows:
        for g in got[r[0]]:
            if all(x[0] != r[0] or x[1] == r[1] for x in rows):
                assert g.n_words == len(words(r[1])) and np.allclose([g.target_loss, g.background_loss, g.difference], [loss(r[1], 1), loss(r[1], 0), loss(r[1], 1) - loss(r[1], 0)])


@pytest.mark.parametrize("chunk", [1 << 19, 300])
def test_lm_scoring(spark, docs, rows, empty, chunk):
    labels_ = labels(spark, rows)
    trusted = {r.doc_id for r in labels_.collect() if r.quality == 1 and r.doc_id is not None}
    corpus = [r[:2] for r in rows]
    got = table(lm_scoring.difference(docs, lm_scoring.trusted_ids(labels_), chunk=chunk))
    same_scores(got, corpus, models(corpus, trusted))
    none = table(lm_scoring.difference(docs, lm_scoring.trusted_ids(labels_.limit(0)), chunk=chunk))
    same_scores(none, corpus, models(corpus, set()))
    assert all(g.difference == 0 for x in none.values() for g in x)
    others = [(1, "w1 w2 never seen w3"), (2, None), (3, "w1 w2"), (3, "w1 w2")]
    outside = lm_scoring.difference(spark.createDataFrame(others, "doc_id long, text string"), lm_scoring.trusted_ids(labels_), docs, chunk=chunk)
    same_scores(table(outside), others, models(corpus, trusted))
    assert lm_scoring.score_corpus(empty, labels_).count() == 0


def test_lm_scores_of_the_whole_table(spark):
    folder = "/root/testdata/sf0.001"
    docs_, labels_ = spark.read.parquet(f"{folder}/documents.parquet"), spark.read.parquet(f"{folder}/labels.parquet")
    corpus = [(r.doc_id, r.text) for r in docs_.collect()]
    trusted = {r.doc_id for r in labels_.collect() if r.quality == 1}
    same_scores(table(lm_scoring.score_corpus(docs_, labels_)), corpus, models(corpus, trusted))


def test_lm_scoring_tells_changed_documents(spark):
    own = spark.createDataFrame([(k, f"a b {k}") for k in range(20)], "doc_id long, text string")
    drawn = own.withColumn("text", F.concat("text", F.udf(lambda: f" {random.SystemRandom().random()}").asNondeterministic()()))
    with pytest.raises(Exception, match="write them to a table first"):
        lm_scoring.difference(drawn, own.select(F.col("doc_id").alias("i")).limit(0)).collect()


def test_packing_and_token_files(docs, rows, empty):
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(public_path("word_bpe_49k.json"))
    ref = collections.defaultdict(list)
    for r in rows:
        ref[r[0]].append([*tok.encode(r[1] or "", add_special_tokens=False).ids, 1])
    out = packing.pack(docs, longest=64).collect()
    assert len({r.sequence_id for r in out}) == len(out)
    assert sorted(i for r in out for i in r.ids) == sorted(i for x in ref.values() for ids in x for i in ids)
    for r in out:
        assert r.length & (r.length - 1) == 0 and r.length <= 64 and r.offset == 0
        assert any(ids[r.start : r.start + r.length] == r.ids and len(ids) == r.doc_tokens for ids in ref[r.doc_id])
        assert r.ids_crc32 == zlib.crc32(np.array(r.ids, "<u4").tobytes())
    assert packing.pack(empty).count() == 0
    tok = Tokenizer.from_file(public_path("byte_bpe_50k.json"))
    want, start = [], 0
    for r in sorted(rows, key=lambda r: (-1 if r[0] is None else r[0])):
        ids = [*tok.encode(r[1] or "", add_special_tokens=False).ids, 2]
        want.append((r[0], start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
        start += len(ids)
    assert sorted(map(tuple, token_files.round_trip(docs, files=3).collect()), key=str) == sorted(want, key=str)
    assert token_files.round_trip(empty).count() == 0


@pytest.mark.parametrize("as_text", [False, True])
@pytest.mark.parametrize("file,kind", [("word_bpe_49k.json", "dropped"), ("byte_bpe_50k.json", "spaced")])
def test_texts_with_strings_of_added_tokens(file, kind, as_text):
    import pyarrow as pa
    from tokenizers import Tokenizer

    from closure_engine.llm._text import blocks
    from closure_engine.llm._tokens import Encoder

    tok = Tokenizer.from_file(public_path(file))
    if as_text:
        tok.encode_special_tokens = True
    texts = ["plain words", "a <|endoftext|> b", "<|endoftext|>", "", "A <|ENDOFTEXT|> B.", "<|startoftext|>x<|endoftext|>", "end", "a\u00a0<|endoftext|> "]
    own = Encoder(public_path(file), kind, as_text)
    for _ in range(2):  # the second time from the cache
        (block,) = blocks(pa.array(texts, pa.large_string()))
        ids, size = own.ids(block)
        assert [x.tolist() for x in np.split(ids, np.cumsum(size)[:-1])] == [tok.encode(t, add_special_tokens=False).ids for t in texts]


def test_batches_are_of_one_bucket(docs, rows):
    packed = packing.pack(docs, longest=64).cache()
    got = packing.batches(packed, 128).collect()
    want = {r.sequence_id: (r.bucket, r.ids) for r in packed.collect()}
    assert sorted(i for g in got for i in g.sequence_ids) == sorted(want) and len({g.batch for g in got}) == len(got)
    for g in got:
        assert g.n_sequences == len(g.ids) and g.n_sequences << g.bucket <= 128
        assert [(g.bucket, x) for x in g.ids] == [want[i] for i in g.sequence_ids]


def test_least_and_null_ids_in_files(spark, tmp_path):
    own = spark.createDataFrame([(None, "none"), (-(2**63), "least"), (2**63 - 1, "most"), (5, None), (None, "again")], "doc_id long, text string")
    manifest = token_files.write_tokens(own, f"file://{tmp_path}/t", files=1)
    assert sorted((r.doc_id for r in token_files.read_tokens(manifest).collect()), key=lambda i: (i is not None, i)) == [None, None, -(2**63), 5, 2**63 - 1]
    got = token_files.fetch(manifest, spark.createDataFrame([(-(2**63),), (2**63 - 1,)], "doc_id long")).collect()
    assert sorted(r.doc_id for r in got) == [-(2**63), 2**63 - 1]


@pytest.fixture(scope="module")
def long_rows():
    """A text of more than a block (1 MiB), a passage of it, the whole of it again, and one more."""
    rng = random.Random(3)
    long = " ".join(f"v{rng.randrange(5000)}" for _ in range(200_000))
    assert len(long) > 1 << 20
    own = [long, "start " + " ".join(long.split()[700:900]) + " end", long, "nothing of it"]
    return [(k, t, *[None] * 6) for k, t in enumerate(own)]


def test_texts_longer_than_a_block(spark, long_rows, monkeypatch):
    docs_ = spark.createDataFrame(long_rows, SCHEMA).coalesce(1)
    test_suffix_dedup(docs_, long_rows, docs_.limit(0))
    test_pieces_of_hot_keys(docs_, long_rows, monkeypatch, 48)
    assert {r.doc_id: r.component_id for r in ngram_join.link(docs_).collect()} == {0: 0, 1: 1, 2: 0, 3: 3}
    same_scores(table(lm_scoring.difference(docs_, spark.createDataFrame([(1,)], "i long"))), [r[:2] for r in long_rows], models([r[:2] for r in long_rows], {1}))
    test_quality_rules(spark, docs_, long_rows, docs_.limit(0))
    bench = spark.createDataFrame([(1, " ".join(long_rows[0][1].split()[150_000:150_030]))], "item_id long, text string")
    assert {r.doc_id for r in decontamination.contaminated(docs_, bench).collect()} == {0, 2}


def test_tables_that_a_result_does_not_read_are_removed(spark, docs, tmp_path, monkeypatch):
    from closure_engine.llm import _work

    monkeypatch.setattr(_work, "shared_dir", lambda _: f"file://{tmp_path}")
    left = lambda: sorted(p.name.split("-")[0] for p in tmp_path.iterdir() if "-" in p.name)
    linked = ngram_join.link(docs)
    assert left() == ["named", "postings"]
    with _work.scratch(spark):
        n = linked.count()
        assert pii.find(docs).count() == n and suffix_dedup.remove_repeats(docs, 50).count() == n
        assert left() == ["base", "named", "postings", "terms"]
    assert left() == ["named", "postings"]


def test_damage_and_fetch(spark, docs, tmp_path):
    manifest = token_files.write_tokens(docs, f"file://{tmp_path}/t", files=2)
    got = token_files.fetch(manifest, spark.createDataFrame([(101,), (135,)], "doc_id long")).collect()
    assert {r.doc_id for r in got} == {101, 135}
    path = manifest.first().path
    with token_files.Reader(path) as r:
        i = int(np.argmax(r.entries[:, 1]))
        frame = bytearray(r._at(int(r.start[i]), int(r.entries[i, 0])))
        frame[len(frame) // 2] ^= 255
        with pytest.raises(Exception):  # noqa: B017
            r.decode(i, bytes(frame))


def test_suffix_dedup(docs, rows, empty):
    seen = collections.Counter(b[i : i + 50] for r in rows for b in [(r[1] or "").encode()] for i in range(len(b) - 49))
    got = table(suffix_dedup.remove_repeats(docs, 50))
    for r in rows:
        b = (r[1] or "").encode()
        gone = bytearray(len(b))
        for i in range(len(b) - 49):
            if seen[b[i : i + 50]] > 1:
                gone[i : i + 50] = b"\1" * 50
        kept = bytes(x for x, g in zip(b, gone) if not g)
        for g in got[r[0]]:
            assert (g.n_bytes, g.n_removed, g.n_spans, g.kept_sha256) == (len(b), sum(gone), len(bytes(gone).replace(b"\0", b" ").split()), hashlib.sha256(kept).hexdigest()) and bytes(g.kept) == kept
    assert suffix_dedup.remove_repeats(empty).count() == 0


def test_maximal_repeats():
    text = np.frombuffer(b"xabcdyabcdzabcqabcd", np.uint8)
    sa = suffix_dedup.suffix_array(text, np.array([len(text)]), 3)
    got = {(bytes(text[sa.at[a] : sa.at[a] + h]), tuple(sorted(sa.at[a : z + 1].tolist()))) for a, z, h in zip(*suffix_dedup.maximal_repeats(sa, 3))}
    assert got == {(b"abc", (1, 6, 11, 15)), (b"abcd", (1, 6, 15))}


@pytest.mark.parametrize("many", [48, 0])
def test_pieces_of_hot_keys(docs, rows, monkeypatch, many):
    from closure_engine.llm import _windows

    monkeypatch.setattr(_windows, "MANY", many)
    first = {}
    for r in sorted((r for r in rows), key=lambda r: (r[0] is None, r[0] or 0)):
        w = words(r[1])
        for i in range(len(w) - 12):
            first.setdefault(tuple(w[i : i + 13]), np.inf if r[0] is None else r[0])
    got = table(fm_dedup.remove_earlier(docs))
    for r in rows:
        w = words(r[1])
        gone = [False] * len(w)
        for i in range(len(w) - 12):
            if first[tuple(w[i : i + 13])] < (np.inf if r[0] is None else r[0]):
                gone[i : i + 13] = [True] * 13
        kept = " ".join(x for x, g in zip(w, gone) if not g)
        assert all((g.n_words, g.n_removed, g.kept) == (len(w), sum(gone), kept) for g in got[r[0]])


@pytest.mark.parametrize("count", [3, 7])
def test_ranges_of_any_number(spark, docs, rows, count):
    before = spark.conf.get("spark.sql.shuffle.partitions")
    spark.conf.set("spark.sql.shuffle.partitions", str(count))
    try:
        test_suffix_dedup(docs, rows, docs.limit(0))
        with pytest.MonkeyPatch.context() as patch:
            test_pieces_of_hot_keys(docs, rows, patch, 48)
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", before)


def test_fm_index(empty):
    rng = random.Random(8)
    text, size, owner = np.array([rng.randrange(4) for _ in range(300)], np.uint64), np.array([120, 80, 100]), np.array([5, 3, 9])
    index = fm_dedup.FMIndex(text, size, 16, owner)
    pattern = np.array([rng.randrange(5) for _ in range(40)], np.uint64)
    room = np.concatenate([np.arange(1, 26), np.arange(1, 16)])  # two streamed documents
    own = [(int(o), text[z - n : z].tolist()) for n, z, o in zip(size, np.cumsum(size), owner)]
    for below in (4, 6, 100):
        length, least = index.matching_statistics(pattern, room, np.full(len(pattern), below), 12)
        for end in range(len(pattern)):
            holders = lambda n: [o for o, t in own if any(t[i : i + n] == pattern[end + 1 - n : end + 1].tolist() for i in range(len(t) - n + 1))]
            most = max([n for n in range(1, min(12, int(room[end])) + 1) if min(holders(n), default=below) < below], default=0)
            assert length[end] == most and (not most or least[end] == min(holders(most)))
    assert fm_dedup.remove_earlier(empty).count() == 0


@pytest.mark.parametrize("kept", [8, 1])
def test_groups_of_copies_and_repeats_within_a_document(spark, kept, monkeypatch):
    from closure_engine.llm import _windows

    monkeypatch.setattr(_windows, "OCCURRENCES", kept)
    rng = random.Random(2)
    own = " ".join(f"u{rng.randrange(900)}" for _ in range(60))
    texts = [own] * 40 + [f"{own} tail{k} {own}" for k in range(12)] + [f"x{k} {own[9:]}" for k in range(12)]
    rows_ = [(1000 - 7 * k, t, *[None] * 6) for k, t in enumerate(texts)]
    docs_ = spark.createDataFrame(rows_, SCHEMA).repartition(4)
    test_suffix_dedup(docs_, rows_, docs_.limit(0))
    test_pieces_of_hot_keys(docs_, rows_, monkeypatch, 3)


def test_quality_rules(spark, docs, rows, empty):
    got = table(quality_rules.quality_verdicts(docs, labels(spark, rows)))
    for r in rows:
        t = r[1] or ""
        w = words(t)
        seen = collections.Counter(tuple(w[i : i + 3]) for i in range(len(w) - 2))
        again = {j for i in range(len(w) - 2) if seen[tuple(w[i : i + 3])] > 1 for j in range(i, i + 3)}
        lines = [x for x in t.split("\n") if words(x)]
        for g in got[r[0]]:
            assert (g.n_words, g.word_chars, g.n_symbols, g.n_dup_lines, g.n_repeat_words) == (len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t)), len(lines) - len(set(lines)), len(again))
            assert g.base_failed == (len(w) < 50 or 100 * len(again) > 50 * len(w)) and not (g.kept and g.base_failed)
    assert quality_rules.quality_verdicts(empty, labels(spark, rows)).count() == 0
    assert quality_rules.quality_verdicts(docs, labels(spark, rows).limit(0)).where("kept = base_failed").count() == 0


def test_quality_method_over_a_whole_table(spark):
    """Scores and verdicts by the definition, from n-grams counted one by one."""
    folder, size = "/root/testdata/sf0.001", 256
    docs_, labels_ = spark.read.parquet(f"{folder}/documents.parquet"), spark.read.parquet(f"{folder}/labels.parquet")
    texts = {r.doc_id: r.text for r in docs_.collect()}
    trusted = {r.doc_id for r in labels_.collect() if r.quality == 1} & set(texts)
    code = {}

    def bucket(gram):
        if gram not in code:
            import pyarrow as pa

            from closure_engine.llm._text import blocks, grams
            from closure_engine.llm._text import words as split

            (block,) = blocks(pa.array([" ".join(gram)], pa.large_string()))
            w = split(block)
            code[gram] = int((w.code if len(gram) == 1 else grams(w.code, 2))[0] % np.uint64(size))
        return code[gram]

    features = {i: [bucket(g) for w in [words(lower(t))] for g in [*((x,) for x in w), *zip(w, w[1:])]] for i, t in texts.items()}
    part = {i: int(quality_rules.half(np.array([i]))[0]) for i in texts}
    count = lambda ids: np.bincount([f for i in ids for f in features[i]], minlength=size)
    raw = count(texts)

    def ratio(ids):
        target, p = count(ids), (raw + 1) / (raw.sum() + size)
        mass = size + 0.1 * target.sum()
        return np.log((target + mass * p) / (target.sum() + mass)) - np.log(p)

    whole, without = ratio(trusted), [ratio({i for i in trusted if part[i] != k}) for k in range(2)]
    mean = lambda r, i: r[features[i]].mean() if features[i] else 0.0
    got = {r.doc_id: r for r in quality_rules.quality_verdicts(docs_, labels_, buckets=size, loss=0.2).collect()}
    cut = np.quantile([mean(without[part[i]], i) for i in trusted if not got[i].base_failed], 0.2)
    for i in texts:
        assert np.isclose(got[i].score, mean(whole, i)) and np.isclose(got[i].threshold, cut)
        assert got[i].kept == (not got[i].base_failed and mean(whole, i) >= cut) or np.isclose(mean(whole, i), cut)
    assert 0 < sum(not g.kept for g in got.values()) < len(got)


@pytest.fixture(scope="module")
def many_trusted(spark):
    """21,000 trusted documents, and as many others; `good` is a word of the trusted ones."""
    docs = spark.range(42_000).select(F.col("id").alias("doc_id"), F.when(F.col("id") < 21_000, "good word").otherwise("bad word").alias("text"))
    return docs, docs.where("doc_id < 21000").select("doc_id", F.lit(1).alias("quality"))


def test_all_trusted_documents_count_in_quality(many_trusted):
    docs, labels_ = many_trusted
    counts = quality_rules.corpus_counts(docs, quality_rules.trusted_ids(labels_))
    assert counts[0].sum() == 3 * 42_000 and counts[1:].sum() == 3 * 21_000


def test_all_trusted_documents_count_in_models(many_trusted):
    docs, labels_ = many_trusted
    got = lm_scoring.score_corpus(docs, labels_).groupBy("n_words", "target_loss", "background_loss").count().collect()
    loss = models([(0, "good word"), (1, "bad word")] * 21_000, {0})
    assert sorted(r["count"] for r in got) == [21_000, 21_000]
    assert np.allclose(sorted((r.target_loss, r.background_loss) for r in got), sorted((loss(t, 1), loss(t, 0)) for t in ("good word", "bad word")))


def test_quantile(spark):
    for n in (1, 2, 7):
        for share in (0.0, 0.3, 0.5, 1.0):
            got = quality_rules.quantile(spark.createDataFrame([(float(k * k),) for k in range(n)], "v double"), share)
            assert np.isclose(got, np.quantile([float(k * k) for k in range(n)], share))


def test_toxicity_held_out(spark, empty):
    rng = random.Random(6)
    make = lambda bad: " ".join(rng.choice(["vile", "nasty"]) if bad and rng.random() < 0.05 else f"t{rng.randrange(900)}" for _ in range(120)) + (" vile" if bad else "")
    rows_ = [(k, make(k % 5 == 0), *[None] * 6) for k in range(900)]
    docs_ = spark.createDataFrame([*rows_, (None, None, *[None] * 6), (5000, "", *[None] * 6)], SCHEMA)
    labels_ = spark.createDataFrame([(k, 1, int(k % 5 == 0)) for k in range(600)] + [(None, 1, 1), (3, None, None)], "doc_id long, quality int, toxic int")
    chain = toxicity.fit_chain(docs_, toxicity.labelled(labels_))
    got = {r.doc_id: r.rejected for r in toxicity.score(docs_, chain).collect()}
    held = [got[k] == (k % 5 == 0) for k in range(600, 900)]
    assert np.mean(held) > 0.97 and not got[None] and not got[5000]
    assert toxicity.accepted(docs_, chain).columns == docs_.columns
    none = toxicity.fit_chain(docs_, toxicity.labelled(labels_.limit(0)))
    assert toxicity.score(docs_, none).where("rejected").count() == 0 and toxicity.score(empty, chain).count() == 0


def test_labels_without_signal_reject_nothing():
    rng = np.random.default_rng(1)
    p, y = rng.random(300), (rng.random(300) < 0.1).astype(float)
    assert toxicity._cut(np.round(p, 1), y) == 1.1 and toxicity._cut(p, np.zeros(300)) == 1.1
    assert 0.6 < toxicity._cut(p, (p > 0.7).astype(float)) < 0.75


def test_chain_feeds_out_of_fold_probabilities():
    """Each link against the same fits made one by one: inputs of the second link are the first
    one's predictions for rows that it was not fitted on."""
    rng = np.random.default_rng(5)
    n, size = 400, 64
    dense = (rng.random((n, size)) < 0.2).astype(float)
    y = np.column_stack([dense[:, 0] * (rng.random(n) < 0.9), np.zeros(n)])
    y[:, 1] = y[:, 0] * dense[:, 1]
    at = [np.flatnonzero(r) for r in dense]
    x = toxicity.Rows(np.concatenate(at), np.ones(int(dense.sum())), np.concatenate([[0], np.cumsum([len(a) for a in at])]))
    folds = np.arange(n) % 3
    chain = toxicity.train(x, y, folds, bits=6)
    logistic = lambda z: 1 / (1 + np.exp(-z))

    def predict(model, rows_, extra):
        buckets, weight, more = model
        return logistic(dense[rows_][:, buckets] @ weight + extra[rows_] @ more)

    extra, one = np.ones((n, 1)), np.zeros(n)
    for f in range(3):
        inside, held = np.flatnonzero(folds != f), np.flatnonzero(folds == f)
        one[held] = predict(toxicity.fit(x.take(inside), extra[inside], y[inside, 0], size, 2e-5, 300), held, extra)
    second = np.column_stack([np.ones(n), one])[:, ::-1]
    want = toxicity.fit(x, second, y[:, 1], size, 2e-5, 300)
    assert all(np.allclose(a, b) for a, b in zip(chain.models[1], want))
    p0 = predict(chain.models[0], slice(None), extra)
    p1 = predict(chain.models[1], slice(None), np.column_stack([p0, np.ones(n)]))
    assert np.allclose(chain.predict(x), np.column_stack([p0, p1]))


def test_fit_is_at_the_minimum():
    """The gradient of the penalised, class-balanced loss is nearly zero where the steps end."""
    rng = np.random.default_rng(6)
    n, size = 300, 8
    dense = (rng.random((n, size)) < 0.4).astype(float)
    y = (rng.random(n) < 1 / (1 + np.exp(2 - 3 * dense[:, 0] - 2 * dense[:, 1]))).astype(float)
    at = [np.flatnonzero(r) for r in dense]
    x = toxicity.Rows(np.concatenate(at), np.ones(int(dense.sum())), np.concatenate([[0], np.cumsum([len(a) for a in at])]))
    own, weight, bias = toxicity.fit(x, np.ones((n, 1)), y, size, 0.01, 4000)
    assert 0 in own.tolist()
    share = np.where(y > 0, 0.5 / y.mean(), 0.5 / (1 - y.mean()))
    miss = (1 / (1 + np.exp(-(dense[:, own] @ weight + bias[0]))) - y) * share / n
    assert np.abs(dense[:, own].T @ miss + 0.01 * weight).max() < 1e-4 and abs(miss.sum()) < 1e-4
