"""The pipeline's stages against what each has to keep, and the registered queries against their SQL."""

import hashlib
import re
from collections import Counter

import numpy as np
import pytest
from tokenizers import Tokenizer

import corpus_pipeline
from treequery.llm import byte_cnn, qgram_bands, queries, toxic_neighbours
from treequery.llm.common import stage


@pytest.mark.parametrize("name", list(queries.ORACLE_SQL))
def test_sql(same_as_sql, name):
    same_as_sql(queries.QUERIES[name], queries.ORACLE_SQL[name])


def test_stages(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    columns, kept = docs.columns, [{r.doc_id for r in docs.collect()}]
    bench = [r.text.lower() for r in spark.read.parquet(f"{sf_dir}/benchmark.parquet").collect()]
    for name, step in corpus_pipeline.STAGES:
        docs = stage(step(spark, docs, sf_dir))
        ids = [r.doc_id for r in docs.select("doc_id").collect()]
        assert len(ids) == len(set(ids)) and set(ids) <= kept[-1]
        kept.append(set(ids))
        if name != "encoding":
            assert docs.columns == columns
        if name == "decontamination":
            assert not any(b in r.text.lower() for r in docs.collect() for b in bench)
    assert kept[-1] == kept[-2] and len(kept[-1]) > 0.6 * len(kept[0])


def test_duplicates_keep_one(spark, sf_dir):
    text = " ".join(f"word{i}" for i in range(60))
    rows = [(3, text, "en"), (5, text + " more", "en"), (9, text, "en"), (9, text, "en"), (7, "another text of its own here", "en"), (8, None, None), (None, text, "en"), (10, "", "en")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    got = sorted((r.doc_id if r.doc_id is not None else -1) for r in corpus_pipeline.near_duplicates(spark, docs, sf_dir).collect())
    assert got == [-1, 3, 7, 8, 10]


def test_rejections(spark, sf_dir):
    docs = spark.createDataFrame([(1, "12 34 !!", None), (2, None, None), (3, "plain words of a text", "en"), (4, "", "en")], "doc_id long, text string, lang string")
    assert [r.doc_id for r in corpus_pipeline.language(spark, docs, sf_dir).collect()] == [3]
    item = spark.read.parquet(f"{sf_dir}/benchmark.parquet").first()
    docs = spark.createDataFrame([(1, "before " + item.text + " after"), (2, "nothing"), (3, None)], "doc_id long, text string")
    assert sorted(r.doc_id for r in corpus_pipeline.decontamination(spark, docs, sf_dir).collect()) == [2, 3]
    assert qgram_bands.edit_budget(len(item.text)) > 0


def plain_language(docs, net):
    """Rows kept: with a letter, and with a best label that the network is surer of than by chance; convolutions as written."""
    kept = []
    for r in docs:
        raw = np.frombuffer((r.text or "").encode(), np.uint8)
        windows = np.full((max(1, -(-len(raw) // byte_cnn.WINDOW)), byte_cnn.WINDOW), 32, np.uint8)
        windows.ravel()[: len(raw)] = raw
        logs = []
        for w in windows:
            e = net.embedding[w].astype(float)
            pooled = np.concatenate([np.max([sum(e[i + k] @ f[k] for k in range(len(f))) for i in range(byte_cnn.WINDOW - len(f) + 1)], axis=0) for f in net.filters])
            z = np.maximum(pooled + net.bias, 0) @ net.out + net.out_bias
            logs.append(z - z.max() - np.log(np.exp(z - z.max()).sum()))
        p = np.exp(np.mean(logs, 0))
        if re.search(r"[^\W\d_]", r.text or "") and (p / p.sum()).max() >= corpus_pipeline.least_score(len(net.labels)):
            kept.append(r.doc_id)
    return kept


def plain_toxicity(docs, labels, index):
    """Scores by a dense matrix: cosines with every example, all that tie with the 25th, weighted votes, the scale."""
    terms = {t: i for i, t in enumerate(index.terms.to_pylist())}
    idf = index.idf

    def vector(text):
        out = np.zeros(len(terms))
        for t, c in Counter(w for w in toxic_neighbours.WORD.findall(text.lower()) if w in terms).items():
            out[terms[t]] = (1 + np.log(c)) * idf[terms[t]]
        norm = np.sqrt((out**2).sum())
        return out / norm if norm else out

    texts = {r.doc_id: r.text or "" for r in docs}
    examples = np.stack([vector(texts[i]) for i in index.doc_ids.tolist()])
    scores = {}
    for i, t in texts.items():
        cosines = np.minimum(examples @ vector(t), 1.0)
        order = np.sort(cosines)[::-1]
        near = np.flatnonzero((cosines > 1e-9) & (cosines >= order[min(toxic_neighbours.NEIGHBOURS, len(order)) - 1] - 1e-9))
        if not len(near):
            scores[i] = index.prior
            continue
        w = 1 / (toxic_neighbours.EPSILON + 1 - cosines[near])
        v = (w * index.toxic[near]).sum() / w.sum()
        scores[i] = float(index.levels[max(0, int((index.edges <= v).sum()) - 1)]), float(v)
    return scores


def edits(item, text):
    """Fewest edits between the item and any stretch of the text."""
    row = np.zeros(len(text) + 1, np.int64)
    steps = np.arange(len(text) + 1)
    for i, c in enumerate(item):
        new = np.empty_like(row)
        new[0] = i + 1
        new[1:] = np.minimum(row[:-1] + (text != c), row[1:] + 1)
        row = np.minimum.accumulate(new - steps) + steps
    return int(row.min())


def test_run_by_brute_force(spark, sf_dir):
    """Every stage's rows on the small tables, each against a plain version of it."""
    from test_operators import brute_components

    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    labels, bench = spark.read.parquet(f"{sf_dir}/labels.parquet"), spark.read.parquet(f"{sf_dir}/benchmark.parquet").collect()
    rows = docs.collect()

    def after(name, have):
        out = stage(dict(corpus_pipeline.STAGES)[name](spark, have, sf_dir))
        return out, {r.doc_id: r for r in out.collect()}

    some = docs.where("n_chars < 1500")
    left = {r.doc_id for r in corpus_pipeline.language(spark, docs, sf_dir).collect()}
    assert sorted(left & {r.doc_id for r in some.collect()}) == sorted(plain_language(some.collect(), byte_cnn.fit(docs)))
    docs, held = after("language", docs)
    index = toxic_neighbours.fit(docs, labels)
    want = plain_toxicity(held.values(), labels, index)
    got = {r.doc_id: r.score for r in toxic_neighbours.score(docs, index).collect()}
    steps = index.edges
    for i, s in want.items():
        if isinstance(s, tuple) and len(steps) and np.abs(steps - s[1]).min() < 1e-6:
            continue  # a vote on a step of the scale: rounding may take it to either side
        assert abs(got[i] - (s[0] if isinstance(s, tuple) else s)) < 1e-9
    before = held
    docs, held = after("toxicity", docs)
    assert set(held) == {i for i in before if got[i] < 0.3}
    found = brute_components([(i, r.text or "") for i, r in held.items()], 5, 80, 100)
    docs, held = after("near_duplicates", docs)
    assert set(held) == {i for i, _, c in found if i == c}
    fold = lambda t: qgram_bands._FOLD[np.frombuffer(t.lower().encode(), np.uint8)]
    items = [fold(b.text) for b in bench]
    clean = set()
    for i, r in held.items():
        text = fold(r.text or "")
        grams = {text[k : k + 8].tobytes() for k in range(len(text) - 7)}
        # a place within the budget shares a q-gram at least, so that others need no table
        near = [m for m in items if any(m[k : k + 8].tobytes() in grams for k in range(len(m) - 7))]
        if not any(edits(m, text) <= qgram_bands.edit_budget(len(m)) for m in near):
            clean.add(i)
    docs, held = after("decontamination", docs)
    assert set(held) == clean
    tok = Tokenizer.from_file(queries.tokenizer("word_bpe_49k.json"))
    out = {r.doc_id: r for r in corpus_pipeline.encoding(spark, docs, sf_dir).collect()}
    assert set(out) == clean and len(rows) > len(clean)
    for i, r in out.items():
        ids = tok.encode(held[i].text or "", add_special_tokens=False).ids
        assert r.n_tokens == len(ids) and r.ids_sha256 == hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest()
        assert r.decoded_sha256 == hashlib.sha256(tok.decode(ids, skip_special_tokens=False).encode()).hexdigest()


def test_stages_take_odd_tables(spark, sf_dir):
    """Empty tables, nulls in any column, repeated rows, and columns whose names the operators use inside."""
    columns = "doc_id long, text string, lang string, n long, rep long, block long, component_id long, score double, held_out boolean, n_chars long"
    odd = [(None, None), (1, None), (2, ""), (3, "plain words of a text that says little"), (3, "plain words of a text that says little"), (None, "words without a number"), (4, "x" * 5000)]
    for rows in ([], odd):
        docs = spark.createDataFrame([(i, t, "en" if t else None, 1, 2, 3, 4, 5.0, True, None) for i, t in rows], columns)
        for name, step in corpus_pipeline.STAGES:
            out = step(spark, docs, sf_dir)
            if name != "encoding":
                assert out.columns == docs.columns
            got = sorted((r.doc_id is not None, r.doc_id or 0) for r in out.select("doc_id").collect())
            kept = [(i, t) for i, t in rows if name != "language" or i is None or (t and re.search("[a-z]", t))]
            kept = [x for k, x in enumerate(kept) if name != "near_duplicates" or x[0] is None or x not in kept[:k]]
            assert got == sorted((i is not None, i or 0) for i, _ in kept)
