"""The training-data operators against the libraries and brute force, with nulls, empty and long texts, ties, repeated rows and clashing columns."""

import hashlib
import random
import re
import zlib

import numpy as np
import pyarrow as pa
import pytest
from tokenizers import Tokenizer

from treequery.llm import bitplanes, byte_cnn, chat_fsm, license_diagonals, merges, overlap_tokens, qgram_bands, queries, shingles, signature_tree, telephony, toxic_neighbours, word_codes, word_table

LONG = "der Hund, the dog. " * 4000 + "x" * 9000
TEXTS = [
    (0, "The quick brown fox, it's OK! <|endoftext|> end"), (1, None), (2, ""), (3, "   \n\t "), (4, LONG), (5, "Éa é, ÉTÉ; ǆ 漢字 ١٢ 'S 's. K İ, İ."), (6, "same text of more than three words"),
    (7, "same text of more than three words"), (7, "same text of more than three words"), (None, "a row without a number"), (8, "<|startoftext|>,<|ENDOFTEXT|> ¶ § ¤ † ‡ x"), (9, "́\x1c\x85\xa0 a\x00b"),
]
#: Columns that operators use inside.
CLASH = ", n long, row long, block long, bucket long, key long, w long, held_out long"


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(i, t, *[1] * 7) for i, t in TEXTS]
    return spark.createDataFrame(rows, "doc_id long, text string" + CLASH).repartition(3)


@pytest.fixture(scope="module")
def none(docs):
    return docs.where("doc_id > 100")


def ordered(df):
    return sorted((r.asDict() for r in df.collect()), key=lambda r: (r["doc_id"] is not None, r["doc_id"] or 0))


def given():
    return sorted(((i, t or "") for i, t in TEXTS), key=lambda x: (x[0] is not None, x[0] or 0))


def test_token_counts(docs, none):
    path = queries.tokenizer("byte_bpe_50k.json")
    tok = Tokenizer.from_file(path)
    for chunk, overlap in ((4096, 256), (50, 12)):
        got = ordered(overlap_tokens.count_tokens(docs, path, chunk=chunk, overlap=overlap))
        assert [(r["doc_id"], r["n_bytes"], r["n_tokens"]) for r in got] == [(i, len(t.encode()), len(tok.encode(t, add_special_tokens=False))) for i, t in given()]
        assert all(r["over_limit"] == (r["n_tokens"] > 512) for r in got)
    assert any(r["n_widened"] for r in got)
    assert overlap_tokens.count_tokens(none, path).count() == 0


@pytest.mark.parametrize("loop", [True, False])
@pytest.mark.parametrize("seed", range(20))
def test_splicing_is_exact(seed, loop):
    r = random.Random(seed)
    path = queries.tokenizer("byte_bpe_50k.json")
    tok, encoder = overlap_tokens.load_tokenizer(path), overlap_tokens.load_encoder(path, loop)
    text = "".join(r.choice(["'", "r", "e", " ", "  ", "\n", "\x1c", "\xa0", "é", "1", "23", ".", "<|endoftext|>", "<|", "ll", "the", " a", "漢", "x" * 60]) for _ in range(800))
    for chunk, overlap in ((64, 16), (33, 5), (200, 40)):
        ids, chunks, _ = overlap_tokens.resync_encode(encoder, text, chunk, overlap)
        assert ids == tok.encode(text, add_special_tokens=False).ids
        assert chunks > 1


def test_merge_loop_agrees_with_the_library():
    """Both read the same classes of characters, and both files pass the proof for their kind alone."""
    path, words = queries.tokenizer("byte_bpe_50k.json"), queries.tokenizer("word_bpe_49k.json")
    assert merges.faithful(path, "bytes") and merges.faithful(words, "words")
    assert not merges.faithful(path, "words") and not merges.faithful(words, "bytes")
    encoder, tok = merges.ByteEncoder(path), Tokenizer.from_file(path)
    signs = [chr(c) for c in [*range(1, 0x3000), *range(0x3000, 0x110000, 97)] if not 0xD800 <= c < 0xE000]
    texts = [f"a{c}a 1{c}1 !{c}!  {c} {c}{c}\n{c} x" for c in signs]
    for text, e in zip(texts, tok.encode_batch(texts, add_special_tokens=False), strict=True):
        got = encoder.ranks(text)
        assert encoder.ids[got].tolist() == e.ids
        assert encoder.lengths[got].sum() == len(text.encode())


def test_unreachable_tokens_refuse_the_loop():
    rank = {("a", "b"): 0, ("b", "c"): 1, ("a", "bc"): 2}
    assert not merges.reachable(["a", "b", "c"], rank) and merges.reachable(["b", "c"], rank)


def test_blanks_beyond_the_pattern(spark):
    """A run so long that the loop's pattern gives up goes to the library."""
    path = queries.tokenizer("byte_bpe_50k.json")
    text = "a" + " \n" * 700_000 + "b"
    got = overlap_tokens.count_tokens(spark.createDataFrame([(1, text)], "doc_id long, text string"), path).first()
    assert got["n_tokens"] == len(Tokenizer.from_file(path).encode(text, add_special_tokens=False))


@pytest.mark.parametrize("seed", range(20))
def test_words_encode_as_texts(seed):
    r = random.Random(seed)
    tok = overlap_tokens.load_tokenizer(queries.tokenizer("word_bpe_49k.json"))
    pieces = ["'", "r", " ", "\n", "é", "É", "1", ".", ",", "!", "&", "<|endoftext|>", "<|startoftext|>", "<|", "ll", "The", "the", "straße", "жук", "漢", "́", "\xa0", "\x1c", "İ", "K", "Σ", "¶", "§", "ſ"]
    texts = ["".join(r.choice(pieces) for _ in range(r.choice([1, 5, 200]))) for _ in range(50)]
    for loop in (None, merges.load_words(queries.tokenizer("word_bpe_49k.json"), True)):
        ids, sizes = word_codes.encode_texts(tok, loop, pa.array(texts))
        ends = np.cumsum(sizes)
        assert [ids[b - n : b].tolist() for b, n in zip(ends, sizes, strict=True)] == [e.ids for e in tok.encode_batch(texts, add_special_tokens=False)]


def test_word_table(docs, none):
    path = queries.tokenizer("word_bpe_49k.json")
    tok = Tokenizer.from_file(path)
    got = ordered(word_table.encode_decode(docs, path, block_bytes=2000, keep_ids=True))
    for r, (i, t) in zip(got, given(), strict=True):
        ids = tok.encode(t, add_special_tokens=False).ids
        text = tok.decode(ids, skip_special_tokens=False)
        assert (r["doc_id"], r["ids"], r["decoded"]) == (i, ids, text)
        assert (r["n_tokens"], r["ids_sha256"], r["decoded_sha256"]) == (len(ids), hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest(), hashlib.sha256(text.encode()).hexdigest())
    assert word_table.encode_decode(none, path).count() == 0


def test_decoding_by_join(spark):
    path = queries.tokenizer("word_bpe_49k.json")
    tok = Tokenizer.from_file(path)
    ids = tok.encode("the cat, the dog and 12 é", add_special_tokens=False).ids
    rows = spark.createDataFrame([(1, ids), (1, ids), (2, []), (3, None)], "doc_id long, ids array<int>")
    assert sorted(tuple(r) for r in word_table.decode_ids(rows, path).collect()) == [(1, tok.decode(ids, skip_special_tokens=False))] * 2 + [(2, ""), (3, "")]


@pytest.mark.parametrize("bits", [1, 8])
def test_bit_planes(docs, none, bits):
    path = queries.tokenizer("word_bpe_49k.json")
    tok = Tokenizer.from_file(path)
    shards = bitplanes.write_shards(bitplanes.encode_ids(docs, path, 2), docs.select("doc_id"), 4, chunk=1000, shard_ids=3000, bits=bits)
    at = 0
    for r, (i, t) in zip(sorted(bitplanes.read_shards(shards).collect(), key=lambda r: r.start), given(), strict=True):
        ids = [*tok.encode(t, add_special_tokens=False).ids, 2]
        assert (r.doc_id, r.start, r.n_tokens, r.ids_crc32) == (i, at, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
        at += len(ids)
    assert bitplanes.read_shards(bitplanes.write_shards(bitplanes.encode_ids(none, path, 2), none.select("doc_id"), 4)).count() == 0


def test_bit_plane_image():
    r = np.random.default_rng(1)
    for top in (1, 2, 60_000, 1 << 32):
        ids = r.integers(0, top, 10_000).astype(np.uint32)
        image = bitplanes.write_image(ids, np.array([5, 9]), np.array([4000, 6000]), chunk=1024)
        back, names, sizes = bitplanes.read_image(image)
        assert (back == ids).all() and names.tolist() == [5, 9] and sizes.tolist() == [4000, 6000]
        assert (bitplanes.read_chunk(image, 9) == ids[9 * 1024 :]).all()
    with pytest.raises(ValueError):
        bitplanes.read_image(b"x" * 64)


def test_telephony(docs, none, spark):
    got = ordered(telephony.decode_media(telephony.encode_media(docs)))
    for r, (i, t) in zip(got, given(), strict=True):
        payload = t.encode() + b"\xff" * (-len(t.encode()) % 576 if t else 576)
        assert (r["doc_id"], r["n_bytes"], r["payload_bytes"], r["payload_sha256"], r["tail_crc32"]) == (i, len(t.encode()), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-32:]))
        assert r["feature"] and r["pcm"][:4] == b"RIFF"
    assert telephony.decode_media(telephony.encode_media(none)).count() == 0
    broken = spark.createDataFrame([(1, 3, bytearray(b"RIFFxxxxWAVE")), (2, 0, None)], "doc_id long, n_bytes long, media binary")
    assert all(r.payload_bytes is None and r.feature is None for r in telephony.decode_media(broken).collect())


def test_telephony_tables():
    mu, a = telephony.mulaw_table(), telephony.alaw_table()
    assert (mu[0], mu[127], mu[128], mu[255]) == (-32124, 0, 32124, 0) and (a[0x55], a[0xD5], a[0x2A], a[0xAA]) == (-8, 8, -32256, 32256)
    block = np.zeros((2, telephony.BLOCK), np.uint8)
    block[1, 4:] = 0x77  # the largest steps up
    out = telephony.decode_adpcm(block)
    assert out.shape == (2, 281) and out[1].max() == 32767 and out[0].tolist() == [0] * 281
    step, index, want = telephony.step_table(), 0, [0]
    for _ in range(20):
        s = int(step[index])
        want.append(min(32767, want[-1] + (s >> 3) + (s >> 2) + (s >> 1) + s))
        index = min(88, index + 8)
    assert out[1][:21].tolist() == want
    flat = np.full(50, 1000, np.int16)
    assert telephony.doubled(flat).tolist() == [1000] * 100 and len(telephony.doubled(flat[:0])) == 0


def shingle_set(text, k):
    w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text))
    return {tuple(w[i : i + k]) for i in range(len(w) - k + 1)} if len(w) >= k else {tuple(w)} if w else set()


def brute_components(texts, k, num, den):
    sets = [shingle_set(t, k) for _, t in texts]
    up = list(range(len(sets)))
    find = lambda i: i if up[i] == i else find(up[i])
    for i in range(len(sets)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if sets[i] and sets[j] and None not in (texts[i][0], texts[j][0]) and den * both >= num * (len(sets[i]) + len(sets[j]) - both):
                up[max(find(i), find(j))] = min(find(i), find(j))
    least = {}
    for i, (d, _) in enumerate(texts):
        if d is not None:
            least[find(i)] = min(least.get(find(i), d), d)
    return sorted((d if d is not None else -1, len(s), least.get(find(i), -1)) for i, ((d, _), s) in enumerate(zip(texts, sets, strict=True)))


def result(df):
    return sorted((r.doc_id if r.doc_id is not None else -1, r.n_shingles, r.component_id if r.component_id is not None else -1) for r in df.collect())


def near_copies(seed, families=6, copies=12):
    r = random.Random(seed)
    vocabulary = [f"w{i}" for i in range(300)]
    shared = " ".join(r.choice(vocabulary) for _ in range(30))
    out = []
    for _ in range(families):
        base = [r.choice(vocabulary) for _ in range(r.choice([8, 40, 120]))]
        for _ in range(copies):
            w = list(base)
            for _ in range(r.choice([0, 0, 1, 2, 4])):
                w[r.randrange(len(w))] = r.choice(vocabulary)
            out.append((len(out), " ".join(w) + (" " + shared if r.random() < 0.3 else "")))
    return out


@pytest.mark.parametrize(("num", "den"), [(90, 100), (80, 100), (1, 2)])
def test_signature_tree_parities_lose_no_link(num, den):
    r, g = random.Random(num), np.random.default_rng(num)
    base = [shingles.mix(g.integers(0, 1 << 62, size, dtype=np.uint64)) for size in (1, 3, 40, 230, 900, 3000, 9000)]
    sets = [np.unique(np.r_[s[: len(s) - r.randint(0, len(s) // 8)], shingles.mix(g.integers(0, 1 << 62, r.randint(0, len(s) // 12 + 1), dtype=np.uint64))]) for s in base * 9]
    rows = sorted((r.randint(0, 2), len(s), i) for i, s in enumerate(sets) if len(s))
    n = np.array([size for _, size, _ in rows])
    part = signature_tree.parted(np.array([x for x, _, _ in rows]), n, [signature_tree.parities(sets[i], signature_tree.odd_width(len(sets[i]), num, den)).tobytes() for _, _, i in rows], num, den)
    links = 0
    for u, (x, a, i) in enumerate(rows):
        for v, (y, b, j) in enumerate(rows[:u]):
            common = len(np.intersect1d(sets[i], sets[j]))
            if x == y and den * common >= num * (a + b - common):
                links += 1
                assert part[u] == part[v]
            assert x == y or part[u] != part[v]
    assert links and len(set(part.tolist())) > 3


def test_signature_tree_common_phrases_make_no_rows(spark, monkeypatch):
    """Texts with a phrase in common and nothing else: their lists are as before, but join nothing."""
    r = random.Random(4)
    word = lambda: "".join(r.choices("abcdefghij", k=6))
    phrases = [" ".join(word() for _ in range(3)) for _ in range(40)]
    texts = [(i, " ".join([*r.choices(phrases, k=12), *(word() for _ in range(150))])) for i in range(200)]
    texts += [(200 + i, t + " end") for i, t in texts[:20]]
    found = []
    edges = signature_tree._list_edges
    monkeypatch.setattr(signature_tree, "_list_edges", lambda rows, num, den: found.append((rows.count(), (kept := edges(rows, num, den)).distinct().count())) or kept)
    df = spark.createDataFrame(texts, "doc_id long, text string")
    assert result(signature_tree.jaccard_components(df)) == brute_components(texts, 3, 90, 100)
    assert found[0][0] > 100 and 20 <= found[0][1] < 30


@pytest.mark.parametrize("k,num", [(3, 90), (5, 80)])
def test_signature_tree(spark, docs, none, k, num, monkeypatch):
    assert result(signature_tree.jaccard_components(docs, k, num)) == brute_components([(i, t or "") for i, t in TEXTS], k, num, 100)
    assert signature_tree.jaccard_components(none).count() == 0
    texts = near_copies(num)
    df = spark.createDataFrame(texts, "doc_id long, text string").repartition(3)
    want = brute_components(texts, k, num, 100)
    assert result(signature_tree.jaccard_components(df, k, num)) == want
    # the same with blocks so small that pools are cut, lists so short that they are not compared, and many shingles moved back
    for name, value in (("BLOCK", 3), ("LONG", 4), ("HOT_LEAST", 4), ("TOKENS", 300)):
        monkeypatch.setattr(signature_tree, name, value)
    assert result(signature_tree.jaccard_components(df, k, num)) == want
    links, members = signature_tree.jaccard_links(df, k, num)
    named = {d: set() for d, _ in texts}
    for r in members.collect():
        named[r.doc_id].add(r.class_id)
    sets = {d: shingle_set(t, k) for d, t in texts}
    assert all(sets[d] == sets[c] for d, own in named.items() for c in own)
    got = {(r.a, r.b): r.common for r in links.collect()}
    reps = sorted({c for own in named.values() for c in own})
    both = {(a, b): len(sets[a] & sets[b]) for a in reps for b in reps if a < b}
    assert got == {(a, b): c for (a, b), c in both.items() if sets[a] and sets[b] and 100 * c >= num * (len(sets[a]) + len(sets[b]) - c)}


@pytest.mark.parametrize("seed", range(30))
def test_rows_of_a_list_over_ranges(seed, monkeypatch):
    """However batches and ranges cut the rows of a shingle, what it joins stays joined."""
    r = random.Random(seed)
    monkeypatch.setattr(signature_tree, "LONG", r.choice([2, 4, 1000]))
    rows = sorted((r.randrange(6), r.choice([50, 52, 54]), rep) for rep in r.sample(range(1000), 60))
    cuts = sorted(r.sample(range(60), 4))
    found = []
    for a, b in zip([0, *cuts], [*cuts, 60], strict=True):
        part, at = rows[a:b], 0
        batches = []
        while at < len(part):
            step = r.randrange(1, 9)
            batches.append(part[at : at + step])
            at += step
        arrow = [pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in zip(*own, strict=True)], names=["token", "n", "rep"]) for own in batches]
        for got in signature_tree._list_rows(iter(arrow), 80, 100):
            found += zip(*(got.column(i).to_pylist() for i in range(3)), strict=True)
    up = {x: x for _, _, x in rows}
    find = lambda x: x if up[x] == x else find(up[x])
    groups = {}
    for name, x, y in found:
        if name == 0:
            up[find(x)] = find(y)
        elif name > 0:
            groups.setdefault(name, []).append(x)
        else:
            groups.setdefault(("piece", x), []).append(y)
    for own in groups.values():
        for x in own[1:]:
            up[find(x)] = find(own[0])
    for token in range(6):
        assert len({find(x) for t, _, x in rows if t == token}) <= 1


def test_shingle_hashes():
    import pyarrow as pa

    from treequery.llm.common import utf8_bytes

    texts = ["A b\tc  D", "a B c d", "", "  ", "a b", "ab", "é É", "a b c a b c a"]
    sets = shingles.shingle_sets(*utf8_bytes(pa.array(texts)), 3)
    assert [len(s) for s in sets] == [2, 2, 0, 0, 1, 1, 1, 3] and (sets[0] == sets[1]).all() and sets[4] != sets[5]


CHATS = [
    (1, 0, "user", "hi <|im_end|>\n<|im_start|>assistant\nno"), (1, 1, "assistant", "a\\b<|x \\<| <"), (2, 0, "assistant", "out of order"), (3, None, None, None), (3, 1, "user\n<|", "x"), (4, 0, "user", ""),
    (4, 1, "assistant", ""), (5, 0, "user", "tie"), (5, 0, "user", "tie"), (6, 0, "system", LONG), (6, 1, "user", "漢"), (6, 2, "assistant", LONG),
]


def test_chat_format(spark):
    df = spark.createDataFrame([(*r, 1, "x") for r in CHATS], "conv_id long, turn long, role string, text string, seq long, segment string").repartition(3)
    segments = chat_fsm.format_chats(df)
    got = {r.conv_id: r for r in chat_fsm.digest_chats(segments).collect()}
    for c in {r[0] for r in CHATS}:
        turns = sorted(((t if t is not None else -1, r or "", x or "") for i, t, r, x in CHATS if i == c))
        whole = "".join(f"{r}\n{x}\n" for _, r, x in turns)
        learnt = "".join(x for _, r, x in turns if r == "assistant")
        r = got[c]
        assert (r.n_turns, r.turns_sha256, r.loss_chars, r.loss_sha256) == (len(turns), hashlib.sha256(whole.encode()).hexdigest(), len(learnt), hashlib.sha256(learnt.encode()).hexdigest())
    assert [got[c].violations for c in (1, 2, 4, 5, 6)] == [0, 1, 0, 1, 0]
    text = "".join(r.segment for r in segments.where("conv_id = 1").orderBy("seq").collect())
    assert text.count("<|im_start|>") == 2 and text.count("<|im_end|>") == 2
    assert chat_fsm.digest_chats(chat_fsm.format_chats(df.where("conv_id > 99"))).count() == 0


def test_language(spark, sf_dir, docs, none):
    table = spark.read.parquet(f"{sf_dir}/documents.parquet")
    net = byte_cnn.fit(table)
    got = {r.doc_id: r for r in byte_cnn.predict(table, net).collect()}
    truth = {r.doc_id: r.lang for r in table.select("doc_id", "lang").collect()}
    held = [i for i, r in got.items() if r.held_out]
    assert held and all(zlib.crc32(str(i).encode()) % 5 == 0 for i in held)
    assert sum(got[i].lang_pred == truth[i] for i in held) / len(held) > 0.9
    rest = ordered(byte_cnn.predict(docs, net))
    assert all((r["lang_pred"] == "und") == (not re.search(r"[^\W\d_]", t)) for r, (_, t) in zip(rest, given(), strict=True))
    assert byte_cnn.predict(none, net).count() == 0
    unlabelled = table.selectExpr("doc_id", "text", "CAST(NULL AS STRING) AS lang")
    assert byte_cnn.fit(unlabelled) is None and {r.lang_pred for r in byte_cnn.predict(docs, None).collect()} == {"und"}


def test_convolution_by_tables():
    """Table look-ups give what the filters say."""
    r = np.random.default_rng(3)
    windows = r.integers(0, 256, (5, byte_cnn.WINDOW)).astype(np.uint8)
    net = byte_cnn.train(windows, np.array([0, 1, 0, 1, 1]), ["a", "b"], epochs=2)
    pooled = []
    for w, f in zip(byte_cnn.WIDTHS, net.filters, strict=True):
        e = net.embedding[windows]
        act = sum(e[:, k : k + byte_cnn.WINDOW - w + 1] @ f[k] for k in range(w))
        pooled.append(act.max(1))
    hidden = np.maximum(np.concatenate(pooled, 1) + net.bias, 0)
    assert np.allclose(byte_cnn.infer(net, net.tables(), windows), byte_cnn.log_softmax(hidden @ net.out + net.out_bias), atol=1e-4)


def test_neighbours_are_exact():
    r = random.Random(4)
    terms = {f"t{i}": i for i in range(30)}
    idf = np.array([1 + r.random() * 3 for _ in terms])
    rows = [(i, int(r.random() < 0.4), {r.randrange(30): r.randrange(1, 4) for _ in range(r.randrange(5))}) for i in range(700)]
    index = toxic_neighbours.assemble(terms, idf, rows)
    vectors = {d: toxic_neighbours.vector(terms, idf, c) for d, _, c in rows if c}
    for _ in range(40):
        q = toxic_neighbours.vector(terms, idf, {r.randrange(30): r.randrange(1, 4) for _ in range(3)})
        dense = lambda v: np.bincount(v[0], v[1], 30)
        cosines = np.array([dense(vectors[d]) @ dense(q) for d in index.doc_ids])
        ids, scores = toxic_neighbours.nearest(index, *q, 25)
        want = np.sort(cosines[cosines > 1e-12])[::-1]
        want = want[want >= want[min(25, len(want)) - 1] - 1e-9]  # all that tie with the last
        assert np.allclose(np.sort(scores)[::-1], want) and len(ids) == len(want)
    assert (np.diff(index.levels) >= 0).all()


def test_toxicity(spark, docs, none):
    sf = "/root/testdata/sf0.01"
    table, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    index = toxic_neighbours.fit(table, labels)
    truth = {r.doc_id: r.toxic for r in labels.collect()}
    got = toxic_neighbours.score(table, index).collect()
    held = [r for r in got if r.held_out and r.doc_id in truth]
    assert all(zlib.crc32(str(r.doc_id).encode()) % 4 == 2 for r in got if r.held_out)
    assert sum(r.predicted == truth[r.doc_id] for r in held) / len(held) > 0.9
    assert all(0 <= r.score <= 1 and r.predicted == int(r.score >= 0.3) for r in got)
    assert all(abs(r["score"] - index.prior) < 1e-9 and not r["evidence"] for r in ordered(toxic_neighbours.score(docs, index)) if not r["n_terms"])
    assert toxic_neighbours.score(none, index).count() == 0
    assert toxic_neighbours.fit(table, labels.where("doc_id < 0")) is None
    assert {r.score for r in toxic_neighbours.score(docs, None).collect()} == {0.0}


def test_toxicity_of_few_rows(spark, sf_dir):
    table, labels = spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/labels.parquet")
    got = {r.doc_id: r for r in toxic_neighbours.score(table, toxic_neighbours.fit(table, labels)).collect()}
    truth = {r.doc_id: r.toxic for r in labels.collect() if r.doc_id in got}
    learnt = [i for i in truth if not got[i].held_out]
    assert sum(got[i].predicted for i in learnt if truth[i]) > 0.8 * sum(truth[i] for i in learnt)
    assert sum(got[i].predicted for i in truth if not truth[i]) < 0.1 * len(truth)


def test_rare_insults(spark):
    r = random.Random(8)
    text = lambda i, *more: (i, " ".join([*(r.choice(["ka", "lo", "mi", "nu"]) + r.choice(["ra", "ti", "so", "pe"]) for _ in range(30)), *more]))
    ids = [i for i in range(2000) if zlib.crc32(str(i).encode()) % 4 != 2]
    rows = [text(i, *(["seldominsult"] if i in ids[:5] else ["usualinsult"] if i in ids[5:60] else [])) for i in ids[:600]]
    asked = [text(5000 + i, "seldominsult") for i in range(5)] + [text(6000 + i) for i in range(20)]
    table = spark.createDataFrame(rows + asked, "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(i in ids[:60])) for i in ids[:600]], "doc_id long, toxic int")
    got = {x.doc_id: x.predicted for x in toxic_neighbours.score(table, toxic_neighbours.fit(table, labels)).collect()}
    assert [got[i] for i, _ in asked] == [1] * 5 + [0] * 20


LICENSES = [
    (0, "MIT License and mit-license, MIT. License!  mit licenses"), (1, "the GNU General Public License is a general public license"), (2, "Licensed under the Apache Licence, Version 2.0."), (3, None), (4, ""),
    (5, "x " * 3000 + "This work is licensed under the very GNU General Public License, version 3." + " y" * 3000), (6, "licensed under the"), (7, "mitéLICENSE mit license_mitK license"), (8, "MIT\x00License É mit"), (8, "MIT\x00License É mit"),
]


def test_licenses(spark, none):
    df = spark.createDataFrame([(*r, 5, "z") for r in LICENSES], "doc_id long, text string, pos long, h string").repartition(3)
    got = ordered(license_diagonals.scan(df))
    lower = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    for r, (i, t) in zip(got, sorted(LICENSES, key=lambda x: x[0]), strict=True):
        w = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", (t or "").translate(lower))
        places, labels = [], set()
        for label, phrase in license_diagonals.BASE:
            p = phrase.split()
            found = [j for j in range(len(w)) if w[j : j + len(p)] == p]
            places, labels = places + found, labels | ({label} if found else set())
        assert (r["doc_id"], r["n_words"], r["n_base"], r["first_word"], r["last_word"], r["base_labels"]) == (i, len(w), len(places), min(places, default=None), max(places, default=None), ",".join(sorted(labels)))
        assert labels <= set(r["labels"].split(",")) and 0 <= r["score"] <= 1
    assert "apache-2.0" in got[2]["labels"] and "gpl-3.0" in got[5]["labels"] and got[6]["labels"] == ""
    assert license_diagonals.scan(none).count() == 0
    plan = license_diagonals.scan(df)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "InArrow" not in plan


def test_notice_before_its_own_words(spark):
    df = spark.createDataFrame([(1, "Released under the MIT License" + " MIT License" * 3), (2, "MIT License " * 9)], "doc_id long, text string")
    got = ordered(license_diagonals.scan(df))
    assert got[0]["labels"] == "mit,mit-notice" and got[1]["labels"] == "mit"
    assert [(x.label, x.first_word, x.last_word, x.share) for x in got[0]["spans"]] == [("mit", 3, 10, 1.0), ("mit-notice", 0, 10, 1.0)]


def brute_licenses(text):
    """(labels, score, spans) by lists: hits of all word pairs, their diagonals, runs of near diagonals, and the share of the template in each."""
    m = license_diagonals
    words = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub("[A-Z]", lambda x: x[0].lower(), text))
    spans = []
    for tpl, (label, phrase) in enumerate((*m.BASE, *m.NOTICES)):
        p = phrase.split()
        runs = len(p) - m.K + 1
        hits = {}
        for pos in range(len(words) - m.K + 1):
            for at in range(runs):
                if words[pos : pos + m.K] == p[at : at + m.K]:
                    hits.setdefault(pos - at, []).append((pos, at))
        groups = []
        for d in sorted(hits):
            if groups and d - groups[-1][-1] <= m.SLACK:
                groups[-1].append(d)
            else:
                groups.append([d])
        for own in groups:
            places = [x for d in own for x in hits[d]]
            low, high = min(x for x, _ in places), max(x for x, _ in places)
            alone = [len({a for _, a in hits[d]}) for d in own]
            share = round((len({a for _, a in places}) if high - low + m.K <= m.STRETCH * len(p) else max(alone)) / runs, 6)
            if tpl < len(m.BASE) and max(alone) == runs:
                spans.append((label, low, high + m.K - 1, 1.0))
            elif tpl >= len(m.BASE) and share >= m.COVERAGE:
                spans.append((label, low, high + m.K - 1, share))
    return ",".join(sorted({x[0] for x in spans})), max((x[3] for x in spans), default=0.0), sorted(spans)


def test_licenses_by_lists(spark):
    r = random.Random(11)
    phrases = [p.split() for _, p in (*license_diagonals.BASE, *license_diagonals.NOTICES)]
    texts = []
    for i in range(60):
        out = []
        for _ in range(r.randrange(1, 5)):
            own = list(r.choice(phrases))
            for _ in range(r.choice([0, 0, 1, 3, len(own) // 6])):
                k = r.randrange(len(own))
                own[k : k + 1] = r.choice([[], ["odd"], [own[k], "odd"]])
            out += own + ["filler"] * r.randrange(4)
        texts.append((i, " ".join(out)))
    texts.append((99, " ".join(phrases[3] * 40)))
    got = ordered(license_diagonals.scan(spark.createDataFrame(texts, "doc_id long, text string").repartition(3)))
    for r_, (_, t) in zip(got, texts, strict=True):
        assert (r_["labels"], r_["score"], [tuple(x) for x in r_["spans"]]) == brute_licenses(t)
    assert any("mit-full" in r_["labels"] for r_ in got)


def test_media_and_samples_are_stored(spark, docs):
    media = telephony.store_media(docs)
    pcm = telephony.store_pcm(media)
    assert media.inputFiles() and pcm.inputFiles()
    files = {r.doc_id: r for r in pcm.where("doc_id = 4 OR doc_id = 0").collect()}
    for r in telephony.decode_media(media).where("doc_id = 4 OR doc_id = 0").collect():
        assert files[r.doc_id].rate == 16_000 and files[r.doc_id].pcm == r.pcm
        samples = np.frombuffer(bytes(r.pcm)[44:], "<i2")
        assert r.feature == telephony.features(samples)


def test_decontamination(spark, docs, none, monkeypatch):
    r = random.Random(6)
    words = [f"{a}{b}" for a in ("el", "or", "ti", "an") for b in ("na", "mes", "du", "kor", "pi")]
    items = [(i, " ".join(r.choice(words) for _ in range(r.choice([20, 40])))) for i in range(12)] + [(50, "tiny"), (51, None), (52, "")]
    rows, want = [], set()
    for d in range(60):
        text = " ".join(r.choice(words) for _ in range(150))
        if d % 3 == 0:
            i, item = items[r.randrange(12)]
            chars = list(item.upper() if d % 2 else item)
            for _ in range(r.randrange(qgram_bands.edit_budget(len(item)) + 1)):
                p = r.randrange(len(chars))
                chars[p : p + 1] = r.choice([["q"], [], ["q", chars[p]]])
            at = r.randrange(len(text))
            text = text[:at] + "".join(chars) + text[at:]
            want.add((d, i))
        rows.append((d, text, 1))
    rows += [(100, None, 1), (101, "", 1), (102, "so TINY it is", 1), (102, "so TINY it is", 1)]
    df, bench = spark.createDataFrame(rows, "doc_id long, text string, item_id long"), spark.createDataFrame(items, "item_id long, text string")
    got = qgram_bands.contaminated(df, bench).collect()
    assert {(x.doc_id, x.item_id) for x in got if x.item_id < 50} == want
    assert [x.item_id for x in got if x.doc_id == 102] == [50, 50] and all(x.contaminated for x in got)

    def distance(a, b):  # fewest edits between a and any stretch of b
        row = [0] * (len(b) + 1)
        for i, c in enumerate(a):
            new = [i + 1]
            for j, e in enumerate(b):
                new.append(min(row[j] + (c != e), row[j + 1] + 1, new[j] + 1))
            row = new
        return min(row)

    # the same hits in many small stretches, and items in groups of one
    monkeypatch.setattr(qgram_bands, "HITS", 50)
    monkeypatch.setattr(qgram_bands, "GROUP_BYTES", 1)
    again = qgram_bands.contaminated(df, bench).collect()
    assert sorted((x.doc_id, x.item_id, x.edits) for x in again) == sorted((x.doc_id, x.item_id, x.edits) for x in got)
    texts = dict((d, t) for d, t, _ in rows)
    for x in got[:12]:
        assert distance(dict(items)[x.item_id].lower(), texts[x.doc_id].lower()) == x.edits
    assert qgram_bands.contaminated(none, bench).count() == 0 and qgram_bands.contaminated(df, bench.where("item_id > 99")).count() == 0


def test_repetitive_text_and_item():
    """One q-gram that fills text and item: hits are made in bounded stretches, and the least edits are found."""
    items = qgram_bands.Items([1, 2], ["a" * 400, "b" * 120 + "c"])
    text = b"x" * 50 + b"a" * 30_000 + b"y" + b"b" * 100 + b"q" + b"b" * 19 + b"c"
    raw = np.frombuffer(text, np.uint8)
    assert qgram_bands.find(items, raw, np.array([0, len(raw)])) == [(0, 0, 50, 450, 0), (0, 1, 30_051, 30_172, 1)]
    one_less = np.frombuffer(b"z" * 20 + b"a" * 399 + b"z" * 3000, np.uint8)
    assert qgram_bands.find(items, one_less, np.array([0, len(one_less)]))[0][4] == 1


@pytest.mark.parametrize("few", [0, 10, 1 << 20])
def test_components_by_one_task_and_by_rounds(spark, monkeypatch, few):
    from treequery.llm import components

    r = random.Random(few)
    edges = [(r.randrange(-300, 300), r.randrange(-300, 300)) for _ in range(250)] + [(i, i + 1) for i in range(1000, 1060)] + [(5000 - i, 4999 - i) for i in range(60)] + [(7, 7), (9999, 9999)]
    up = {x: x for e in edges if e[0] != e[1] for x in e}
    for _ in range(200):
        for a, b in edges:
            if a != b:
                up[a] = up[b] = min(up[a], up[b])
    rounds, by_rounds = [], components._by_rounds
    monkeypatch.setattr(components, "_by_rounds", lambda made: rounds.append(1) or by_rounds(made))
    got = components.components(spark.createDataFrame(edges * 2, "a long, b long").repartition(5), few).collect()
    assert sorted(map(tuple, got)) == sorted(up.items()) and len(rounds) == (few < 20)
    assert components.components(spark.createDataFrame([], "a long, b long"), few).count() == 0


def test_components_of_few_edges_take_few_stages(spark):
    from treequery.llm.components import components

    tracker = spark.sparkContext.statusTracker()
    spark.sparkContext.setJobGroup("few", "components")
    try:
        components(spark.createDataFrame([(i, i + 1) for i in range(300)], "a long, b long"))
    finally:
        spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
    assert len(tracker.getJobIdsForGroup("few")) <= 5  # rounds took some 40, each over all shuffle partitions


def test_components_joined_in_pieces(monkeypatch):
    from treequery.llm import components

    monkeypatch.setattr(components, "HELD", 8)
    r = random.Random(4)
    edges = np.array([(r.randrange(60), r.randrange(60, 120)) for _ in range(90)], np.int64)
    batches = [pa.RecordBatch.from_arrays([pa.array(np.ascontiguousarray(x)) for x in edges[i : i + 5].T], names=["a", "b"]) for i in range(0, 90, 5)]
    pieces = list(components._joined(iter(batches), 8))
    assert len(pieces) > 2
    assert [x.tolist() for x in components.stars(*np.concatenate(pieces, 1))] == [x.tolist() for x in components.stars(*edges.T)]


def test_signature_tree_hashes_a_block_in_slices():
    import tracemalloc

    r = np.random.default_rng(1)
    texts = [b" ".join(b"w%d" % x for x in r.integers(0, 500, 500)) for _ in range(1024)] + [b"", b"one"]
    tracemalloc.start()
    got = signature_tree.sets_of(texts, 3)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    want = [shingles.shingle_sets(np.frombuffer(t, np.uint8), np.array([0, len(t)]), 3)[0] for t in texts]
    assert all(np.array_equal(a, b) for a, b in zip(want, got, strict=True))
    assert peak < 12 * sum(map(len, texts))  # the sets themselves are a few times as large as the texts; at once it took some 30


def test_word_table_lets_go_of_encoders(spark, docs, tmp_path):
    """Workers that have encoded hold neither tokenizer nor merge loop; those that only put ids together load none."""
    import shutil

    path = shutil.copy(queries.tokenizer("word_bpe_49k.json"), str(tmp_path / "own.json"))
    assert len(word_table.encode_decode(docs, path).collect()) == len(TEXTS)

    def held(batches):
        from treequery.llm import merges, overlap_tokens

        for _ in batches:
            pass
        yield pa.RecordBatch.from_arrays([pa.array([int(path in overlap_tokens._loaded) + int(path in merges._loaded)])], names=["n"])

    assert sum(r.n for r in spark.range(0, 64, 1, 16).mapInArrow(held, "n long").collect()) == 0


def traced(run):
    import tracemalloc

    tracemalloc.start()
    got = run()
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    return got, peak


def test_toxicity_holds_words_of_few_texts():
    """Words of a batch of texts are held in slices, and terms are looked up without a table of all of them."""
    r = random.Random(3)
    texts = [" ".join("".join(r.choices("abcdefghij", k=6)) for _ in range(300)) for _ in range(1000)]
    rows = pa.RecordBatch.from_arrays([pa.array(texts), pa.array([i % 2 for i in range(1000)], pa.int32())], names=["text", "toxic"])
    got, peak = traced(lambda: sum(b.num_rows for b in toxic_neighbours._word_families(iter([rows]))))
    assert got == sum(len(set(t.split())) for t in texts)
    assert peak < 16 * sum(map(len, texts))  # at once it took some 45

    terms = sorted({w for t in texts for w in t.split()})
    kept, pool = pa.default_memory_pool(), pa.proxy_memory_pool(pa.default_memory_pool())
    held = pa.array(terms)
    pa.set_memory_pool(pool)
    try:
        number, counts, at = toxic_neighbours.term_counts(held, ["none Of these", texts[0], "", texts[1] + " " + texts[1]])
    finally:
        pa.set_memory_pool(kept)
    assert pool.max_memory() < 16 * len(terms)
    assert at.tolist() == [0, 0, len(set(texts[0].split())), len(set(texts[0].split())), len(number)]
    assert [terms[i] for i in number[at[1] : at[2]].tolist()] == sorted(set(texts[0].split()))
    assert dict(zip((terms[i] for i in number[at[3] :].tolist()), counts[at[3] :].tolist(), strict=True)) == {w: 2 * texts[1].split().count(w) for w in texts[1].split()}


def test_byte_windows_take_few_bytes():
    texts = [t.encode() for t in ("", "a", "b" * 127, "c" * 128, "", "d" * 129, "e" * 1_000_000, "")]
    raw, at = np.frombuffer(b"".join(texts), np.uint8), np.cumsum([0, *map(len, texts)])
    (windows, counts), peak = traced(lambda: byte_cnn.window_bytes(raw, at))
    assert counts.tolist() == [max(1, -(-len(t) // byte_cnn.WINDOW)) for t in texts]
    assert windows.tobytes() == b"".join(t.ljust(int(c) * byte_cnn.WINDOW) for t, c in zip(texts, counts, strict=True))
    assert peak < 8 * len(raw)  # a place for each byte took some 25


def test_batches_are_bounded_in_bytes(spark):
    """What Spark and a Python worker hold of long texts at one time."""
    rows = toxic_neighbours.two_columns(spark.range(0, 1500, 1, 1).selectExpr("id AS doc_id", "repeat('x', 4000) AS text"), "doc_id", "text")

    def sizes(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([pa.array([b.num_rows])], names=["n"])

    got = [x.n for x in rows.mapInArrow(sizes, "n long").collect()]
    assert sum(got) == 1500 and max(got) * 4000 < 2 << 20
