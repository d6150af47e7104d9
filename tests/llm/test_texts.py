"""Operators on texts against plain versions: repetition, SimHash, longest match, pieces, token files, language models, rules."""

import itertools
import random
import re
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
import xxhash
from pyspark.sql import functions as F

from wordmine.llm import buffers, lm_score, longest_match, near_copies, pieces, registry, repetition, rules, simhash, token_files

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, n_words string, size string, fp string, kept string"
ODD = [None, "", " \n\t ", "one", "one two", "a b c", "x" * 5000, "rep it rep it rep it rep it rep it rep it", "l1 a\nl1 a\nl1 a\n\n\nl2", "Ünï çödé wörds ▁ mark ▁▁", "tab\tand\x0bvt\x0cff\rcr", "a  b   c    d", "👍🏽 emoji 漢字 text", "\x00 nul", "<|endoftext|> inside<|startoftext|>", "it's we'll 'tis 12,345.67 #$%&"]


def words(text):
    return re.findall(r"[^\x20\x09-\x0D]+", text or "")


def odd_texts(seed=5, n=120):
    r = random.Random(seed)
    base = [" ".join(r.choice("the of and idle words come again Straße naïve 12 x|y ###".split()) for _ in range(r.randrange(1, 80))) for _ in range(n)]
    near = [b.replace("the", "teh", 1) for b in base[:40]]
    return ODD + base + near + base[:10]


@pytest.fixture(scope="module")
def docs(spark):
    texts = odd_texts()
    rows = [(i, t, "en", "s", None, "x", "y", "z", "k") for i, t in enumerate(texts)]
    rows += [(None, "no id at all", "en", "s", None, "x", "y", "z", "k"), (3, texts[30], "en", "s", None, "x", "y", "z", "k")]
    return spark.createDataFrame(rows, SCHEMA).repartition(3)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def test_spans_and_hashes_do_not_depend_on_the_buffer():
    column = pa.array(ODD)
    buf, at = buffers.utf8(column)
    starts, ends, bounds = buffers.words(buf, at)
    assert [bytes(buf[s:e]) for s, e in zip(starts, ends)] == [w.encode() for t in ODD for w in words(t)]
    assert np.diff(bounds).tolist() == [len(words(t)) for t in ODD]
    all_words = [w for t in ODD for w in words(t)]
    hashes = buffers.Hasher(buf)(starts, ends)
    for k in range(0, len(all_words), 7):
        one = np.frombuffer(("  " + all_words[k]).encode(), np.uint8)
        assert buffers.Hasher(one)(np.array([2]), np.array([len(one)]))[0] == hashes[k]
    assert len(set(hashes.tolist())) == len(set(all_words))


def plain_repetition(text):
    ws = words(text)
    lines = [x for x in (text or "").split("\n")]
    out = {"n_words": len(ws), "word_chars": sum(map(len, ws)), "n_symbols": sum(c in "#*$%&|<>" for c in text or "")}
    out["n_dup_lines"] = sum(bool(words(x)) and x in lines[:i] for i, x in enumerate(lines))
    out["dup_line_chars"] = sum(sum(map(len, words(x))) for i, x in enumerate(lines) if x in lines[:i])
    for n in {5, *repetition.NGRAM_LIMITS}:
        grams = [tuple(ws[i : i + n]) for i in range(len(ws) - n + 1)]
        times = Counter(grams)
        if n == 5:
            out["n_repeat_words"] = len({i + j for i, g in enumerate(grams) if times[g] > 1 for j in range(n)})
        out[f"dup_{n}gram_chars"] = sum(len(ws[k]) for k in {i + j for i, g in enumerate(grams) if g in grams[:i] for j in range(n)})
    return out


def test_repetition_matches_plain_counts(docs, empty):
    found = repetition.repetition(docs, keep=["doc_id", "text"]).collect()
    assert len(found) == docs.count()
    for r in found:
        want = plain_repetition(r.text)
        assert {m: r[m] for m in repetition.MEASURES} == want, r.text
        assert r.base_failed == (want["n_words"] < 10 or 100 * want["n_repeat_words"] > 20 * want["n_words"])
        assert not (r.base_failed and r.kept)
    assert repetition.repetition(empty).count() == 0
    assert set(docs.columns) - {"n_words", "kept"} <= set(repetition.repetition(docs).columns)


def plain_fingerprint(text):
    ws = (text or "").encode().lower().split()
    grams = [b" ".join(ws[i : i + 3]) for i in range(len(ws) - 2)] or ([b" ".join(ws)] if ws else [])
    hashes = [xxhash.xxh64_intdigest(g, seed=42) for g in grams]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def plain_components(prints, distance=2):
    """A root for each fingerprint, over links of at most so many bits, by trying all pairs."""
    distinct = sorted(set(prints))
    parent = {p: p for p in distinct}

    def find(p):
        while parent[p] != p:
            p = parent[p]
        return p

    for a, b in itertools.combinations(distinct, 2):
        if (a ^ b).bit_count() <= distance:
            parent[find(a)] = find(b)
    return {p: find(p) for p in distinct}


def test_simhash_matches_all_pairs(docs, empty):
    found = simhash.near_duplicates(docs).collect()
    rows = docs.select("doc_id", "text").collect()
    prints = [plain_fingerprint(r.text) for r in rows]
    roots = plain_components(prints)
    low = {}
    for r, p in zip(rows, prints):
        if r.doc_id is not None:
            low[roots[p]] = min(low.get(roots[p], 1 << 60), r.doc_id)
    want = sorted(((r.doc_id, f"{p:016x}", low.get(roots[p])) for r, p in zip(rows, prints)), key=repr)
    assert sorted(((r.doc_id, r.fingerprint, r.component_id) for r in found), key=repr) == want
    assert simhash.near_duplicates(empty).count() == 0


def random_prints(r):
    prints = {0, (1 << 64) - 1}
    for _ in range(30):
        p = r.getrandbits(64)
        prints.add(p)
        for _ in range(6):  # chains with steps of one to three bits
            for bit in r.sample(range(64), r.randint(1, 3)):
                p ^= 1 << bit
            prints.add(p)
    return prints


def test_radii_of_segments_add_up():
    assert simhash.segment_radii(2) == [(32, 32, 1), (0, 32, 0)]
    for d in (0, 2, 4):
        assert sum(r + 1 for _, _, r in simhash.segment_radii(d)) == d + 1 and sum(w for _, w, _ in simhash.segment_radii(d)) == 64


@pytest.mark.parametrize("distance, crowd", [(2, 64), (2, 3), (2, 1), (4, 64), (4, 2), (0, 64)])
def test_links_join_exactly_what_a_distance_allows(spark, distance, crowd):
    r = random.Random(3)
    prints = random_prints(r)
    center = r.getrandbits(64)  # a crowd that shares segments, within two bits of a center and not of each other
    prints |= {center ^ (1 << r.randrange(64)) ^ (1 << r.randrange(64)) for _ in range(60)} | {center ^ (r.getrandbits(32) & r.getrandbits(32)) for _ in range(40)}
    signed = [p - (1 << 64) if p >> 63 else p for p in prints]
    frame = spark.createDataFrame([(p,) for p in signed], "fp long")
    links = simhash.near_links(frame, distance, crowd).collect()
    assert all(((x.a ^ x.b) % (1 << 64)).bit_count() <= distance for x in links)
    found = {x.node: x.root for x in simhash.components(spark.createDataFrame(links, "a long, b long")).collect()}
    groups = {}
    for p in signed:
        groups.setdefault(found.get(p, p), set()).add(p % (1 << 64))
    want = {}
    for p, root in plain_components(list(prints), distance).items():
        want.setdefault(root, set()).add(p)
    assert sorted(map(sorted, groups.values())) == sorted(map(sorted, want.values()))


def shingle_set(text, size=5):
    ws = [re.sub("[A-Z]", lambda m: m[0].lower(), w) for w in words(text)]
    return frozenset(tuple(ws[i : i + size]) for i in range(max(1, len(ws) - size + 1))) if ws else frozenset()


def plain_groups(texts, similarity=0.8):
    """Groups of texts (by number) linked at the similarity, by trying all pairs that share a shingle."""
    sets = [shingle_set(t) for t in texts]
    parent = list(range(len(texts)))

    def find(i):
        while parent[i] != i:
            i = parent[i]
        return i

    where = {}
    for i, s in enumerate(sets):
        for g in s or [None]:
            where.setdefault(g, []).append(i)
    for pair in {p for own in where.values() for p in itertools.combinations(own, 2)}:
        a, b = sets[pair[0]], sets[pair[1]]
        if not (a or b) or len(a & b) >= similarity * len(a | b):
            parent[find(pair[0])] = find(pair[1])
    return [find(i) for i in range(len(texts))]


@pytest.mark.parametrize("limit", [500_000, 0])
def test_one_row_of_each_group_of_near_copies_is_kept(spark, docs, empty, limit):
    named = docs.withColumnsRenamed({"n_words": "k1", "size": "key_1", "fp": "gone_2", "kept": "node"}).withColumn("l1", F.lit(1)).withColumn("g1", F.lit(2))
    kept = near_copies.keep_one(named, broadcast_rows=limit).collect()
    assert near_copies.keep_one(empty).count() == 0
    rows = docs.select("doc_id", "text").collect()
    best = {}
    for r, root in zip(rows, plain_groups([r.text for r in rows])):
        best[root] = min(best.get(root, 1 << 60), 1 << 59 if r.doc_id is None else r.doc_id)
    assert sorted(1 << 59 if r.doc_id is None else r.doc_id for r in kept) == sorted(best.values())
    assert kept[0].asDict().keys() == dict.fromkeys(named.columns).keys()


def test_near_copies_are_found_and_others_are_not(spark):
    """Against all pairs: links found at the similarity and above, and none below."""
    r = random.Random(8)
    texts = [" ".join(f"w{r.randrange(3000)}" for _ in range(r.randrange(60, 500))) for _ in range(60)]
    for t in texts[:60]:
        for rate in (0.002, 0.005, 0.01, 0.015, 0.02, 0.03, 0.05):
            texts.append(" ".join(w if r.random() > rate else f"x{r.randrange(3000)}" for w in t.split()))
    texts += [f"{texts[0]} tail {i % 3} {i}" for i in range(150)]  # a large group
    frame = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(4)
    found = near_copies.sketches(frame)
    nodes = found.groupBy("node").agg(F.min("doc_id").alias("id"), *[F.min(c).alias(c) for c in ("n", "k1", "k2", *near_copies._FP)]).cache()
    ids = {x.node: x.id for x in nodes.select("node", "id").collect()}
    links = {tuple(sorted((ids[x.a], ids[x.b]))) for x in near_copies.near_copy_links(frame, nodes).collect()}
    sets = [shingle_set(t) for t in texts]
    alike = lambda a, b: len(sets[a] & sets[b]) / len(sets[a] | sets[b])
    assert links and all(alike(a, b) >= 0.8 for a, b in links)
    kept = {x.doc_id for x in near_copies.keep_one(frame).collect()}
    groups = plain_groups(texts)
    want = len(texts) - len(set(groups))
    assert all(len({groups[a], groups[b]}) == 1 for a, b in links)
    assert 0.9 * want <= len(texts) - len(kept) <= want


def test_no_link_at_the_similarity_is_left_out(spark):
    """Pairs barely over the similarity, texts of few words, and a group whose common shingles others share: as by all pairs."""
    r = random.Random(5)
    texts = [" ".join(f"w{r.randrange(9000)}" for _ in range(n)) for n in (*range(1, 40), *(r.randrange(40, 400) for _ in range(120)))]
    for t in texts[:]:
        ws = t.split()
        n = max(1, len(ws) - 4)
        texts += [" ".join([*ws, *(f"x{r.randrange(9000)}" for _ in range(n // 4))]), " ".join([*ws, *(f"y{r.randrange(9000)}" for _ in range(n // 4 + 1))])]
    common = " ".join(f"c{i}" for i in range(60))
    texts += [f"{common} {' '.join(f'z{r.randrange(9000)}' for _ in range(r.randrange(4, 30)))}" for _ in range(120)]
    frame = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(4)
    best = {}
    for k, root in enumerate(plain_groups(texts)):
        best.setdefault(root, k)
    assert sorted(x.doc_id for x in near_copies.keep_one(frame).collect()) == sorted(best.values())


def test_automaton_is_greedy_longest_match(docs, empty):
    r = random.Random(9)
    for _ in range(200):
        vocabulary = {bytes(r.choices(b"abc", k=r.randint(1, 6))) for _ in range(r.randint(1, 25))}
        machine = longest_match.Automaton(vocabulary)
        for _ in range(20):
            text = bytes(r.choices(b"abcd", k=r.randint(0, 20)))
            assert machine.count(text) == len(greedy(text, vocabulary))
    vocabulary = longest_match.vocabulary(registry.tokenizer_file("piece_bpe_32k.model"))
    known = set(vocabulary)
    for row in longest_match.token_counts(docs, vocabulary).join(docs.select("doc_id", "text").where("doc_id <> 3"), "doc_id").collect():
        assert row.n_words == len(words(row.text))
        assert row.n_tokens == sum(len(greedy(("▁" + w).encode(), known)) for w in words(row.text))
    assert longest_match.token_counts(empty, vocabulary).count() == 0


def greedy(text, vocabulary):
    out, i = [], 0
    while i < len(text):
        n = next((n for n in range(min(60, len(text) - i), 1, -1) if text[i : i + n] in vocabulary), 1)
        out.append(text[i : i + n])
        i += n
    return out


@pytest.fixture(scope="module")
def unigram():
    """The library's own Viterbi over the same pieces and scores."""
    import sentencepiece
    from sentencepiece import sentencepiece_model_pb2 as pb

    proto = pb.ModelProto()
    proto.ParseFromString(open(registry.tokenizer_file("piece_bpe_32k.model"), "rb").read())
    parts = pieces.load(registry.tokenizer_file("piece_bpe_32k.model"))
    proto.trainer_spec.model_type = pb.TrainerSpec.UNIGRAM
    for i, s in parts["scores"].items():
        proto.pieces[i].score = s
    # the library puts an unknown character ten below the worst piece: in thousandths as here, one piece carries the rest
    return sentencepiece.SentencePieceProcessor(model_proto=proto.SerializeToString()), parts


def score_of(ids, parts, text, low):
    return sum(parts["scores"].get(i, 0) for i in ids)


def test_pieces_are_the_best_cut_and_decode_to_the_text(docs, empty, unigram):
    library, parts = unigram
    known = {parts["pieces"][i] for i in parts["scores"]}
    found = pieces.encode_documents(docs, parts).collect()
    assert len(found) == docs.count() and "text" not in found[0].asDict()
    texts = dict(docs.where("doc_id is not null and doc_id <> 3").select("doc_id", "text").collect())
    checked = 0
    for r in found:
        text = texts.get(r.doc_id)
        assert r.round_trip == ("▁" not in (text or "")) or r.doc_id is None or r.doc_id == 3
        if text and r.doc_id != 3 and all(c == " " or c in known for c in text) and "▁" not in text:
            assert r.ids == library.encode(text), text
            checked += 1
    assert checked > 100
    coded = pieces.encode_documents(docs, parts, keep=["doc_id", "n_chars"])
    back = dict(pieces.decode_documents(coded, parts).where("doc_id <> 3").select("doc_id", "text").collect())
    assert all(back[i] == (t or "").replace("▁", " ") for i, t in texts.items())
    assert pieces.encode_documents(empty, parts).count() == 0


def test_words_remembered_in_flat_arrays_change_no_id(unigram):
    model, r = pieces.PieceModel(**unigram[1]), random.Random(2)
    texts = ["".join(r.choices(["the", "there", "ß", "日本", " ", " ", "\n", "x" * 40, "🙂"], k=r.randint(0, 30))) for _ in range(600)]
    buffer = lambda some: buffers.utf8(pa.array(some, pa.string()))
    whole, bounds = pieces.encode(*buffer(texts), model, pieces.Memory())
    for words in (0, 7, 40, 10_000):
        memory, got = pieces.Memory(words), []
        for k in range(0, len(texts), 20):
            ids, at = pieces.encode(*buffer(texts[k : k + 20]), model, memory)
            got += [ids[i:j].tolist() for i, j in zip(at[:-1], at[1:])]
        assert got == [whole[i:j].tolist() for i, j in zip(bounds[:-1], bounds[1:])]
        assert len(memory.keys) == len(memory.at) == len(memory.sizes) <= words and (np.diff(memory.keys.view(np.int64) ^ np.int64(-(1 << 63))) > 0).all()
        assert len(memory.ids) == memory.sizes.sum()
    # half a million words
    memory = pieces.Memory()
    for k in range(5):
        n = 100_000
        memory.add(np.arange(k * n, (k + 1) * n, dtype=np.uint64), np.zeros(3 * n, np.int32), np.arange(n) * 3, np.full(n, 3))
    assert sum(x.nbytes for x in (memory.keys, memory.ids, memory.at, memory.sizes)) < 20 << 20


def test_shared_prefixes_change_no_cut(unigram):
    library, parts = unigram
    model = pieces.PieceModel(**parts)
    r = random.Random(1)
    some = sorted({"▁" + "".join(r.choices("abcdeinorst", k=r.randint(1, 14))) for _ in range(400)} | {"▁the", "▁ther", "▁there", "▁thereof"})
    together = pieces.encode_sorted(some, model)
    assert together == [pieces.encode_sorted([w], model)[0] for w in some]
    assert together == [library.encode(w[1:]) for w in some]
    # brute force over all cuts of short words
    ids = {model.pieces[i]: i for i in parts["scores"]}
    for word in some[:40]:
        if len(word) <= 9:
            best = max(sum(parts["scores"][ids[p]] for p in cut) for cut in cuts(word) if all(p in ids for p in cut))
            assert sum(parts["scores"][i] for i in together[some.index(word)]) == best


def cuts(word):
    if not word:
        yield []
    for n in range(1, len(word) + 1):
        for rest in cuts(word[n:]):
            yield [word[:n], *rest]


def test_token_files_round_trip(spark, docs, empty, tmp_path):
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(registry.tokenizer_file("word_bpe_49k.json"))
    folder = f"file://{tmp_path}/a"
    manifest = token_files.write_files(docs, folder, registry.tokenizer_file("word_bpe_49k.json"), end_id=2)
    found = token_files.read_digests(spark, folder, manifest).orderBy("start").collect()
    rows = docs.select("doc_id", "text").collect()
    coded = [(-1 if r.doc_id is None else r.doc_id, library.encode(r.text or "", add_special_tokens=False).ids + [2]) for r in rows]
    want = Counter((i, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())) for i, ids in coded)
    assert Counter((-1 if r.doc_id is None else r.doc_id, r.n_tokens, r.ids_crc32) for r in found) == want
    order = [-1 if r.doc_id is None else r.doc_id for r in found]
    assert order == sorted(order)
    assert [r.start for r in found] == [sum(x.n_tokens for x in found[:k]) for k in range(len(found))]
    by_id = dict(coded)
    for m in manifest:
        file = token_files.Reader(folder, m["name"])
        for k in (0, len(file) - 1):
            if file.doc_ids[k] not in (token_files.NO_ID, 3):
                assert file.ids(k).tolist() == by_id[int(file.doc_ids[k])] and file.doc_ids[file.find(int(file.doc_ids[k]))] == file.doc_ids[k]
        assert file.find(10**9) == -1
    folder = f"file://{tmp_path}/b"
    assert token_files.read_digests(spark, folder, token_files.write_files(empty, folder, registry.tokenizer_file("word_bpe_49k.json"))).count() == 0


def test_word_encoder_equals_whole_text_encoding(spark, monkeypatch):
    encoder = token_files.WordEncoder(registry.tokenizer_file("word_bpe_49k.json"))
    assert encoder.by_part
    odd = odd_texts(8, 60) + ["'s'S''s !'s a's don't '' ’s Ǆ İstanbul ΣΑΣ école ́x ½² ﬁn", "A.B,C;D e-mail@x.y 3rd 1st", "\x00 a\x00b \x85x\xa0y <| <|startoftext|>x × ÷ Þþß"]
    texts = odd + [r.text for r in registry.table(spark, "/root/testdata/sf0.01", "documents").select("text").collect()]
    whole = [e.ids for e in encoder.tokenizer.encode_batch([t or "" for t in texts], add_special_tokens=False)]

    def check(some, step):
        for k in range(0, len(some), step):
            ids, at = encoder.documents(*buffers.utf8(pa.array(some[k : k + step], pa.string())))
            assert [ids[i:j].tolist() for i, j in zip(at[:-1], at[1:])] == whole[k : k + step]

    check(texts, 50)
    monkeypatch.setattr(token_files, "REMEMBERED_WORDS", 40)
    monkeypatch.setattr(token_files, "REMEMBERED_PARTS", 30)
    check(odd, 3)  # memories that start anew all the time


def test_token_files_part_an_id_that_fills_files(spark, tmp_path):
    texts = [f"text number {i} of many" for i in range(200)]
    rows = [(7 if i % 2 else None, t) for i, t in enumerate(texts)] + [(i, "x") for i in range(20)]
    frame = spark.createDataFrame(rows, "doc_id long, text string").repartition(4)
    folder = f"file://{tmp_path}/hot"
    manifest = token_files.write_files(frame, folder, registry.tokenizer_file("word_bpe_49k.json"), end_id=2, files=8)
    assert len(manifest) >= 6 and max(m["n_docs"] for m in manifest) < 80
    found = token_files.read_digests(spark, folder, manifest).orderBy("start").collect()
    order = [-1 if r.doc_id is None else r.doc_id for r in found]
    assert len(order) == 220 and order == sorted(order)
    assert [r.start for r in found] == [sum(x.n_tokens for x in found[:k]) for k in range(220)]


@pytest.mark.parametrize("part_bytes, block, broadcast_rows", [(12 << 20, 2 << 20, 1000), (2000, 300, 0)])
def test_language_models_match_plain_counts(spark, docs, empty, part_bytes, block, broadcast_rows):
    target = docs.where("doc_id % 3 = 0").select("doc_id")
    found = lm_score.cross_entropy_difference(docs, target, part_bytes=part_bytes, block_bytes=block, broadcast_rows=broadcast_rows).collect()
    rows = docs.select("doc_id", "text").collect()
    texts = [[re.sub("[A-Z]", lambda m: m[0].lower(), w) for w in words(r.text)] for r in rows]
    wanted = [r.doc_id is not None and r.doc_id % 3 == 0 for r in rows]
    uni, pairs = [Counter(), Counter()], [Counter(), Counter()]
    for t, w in zip(texts, wanted):
        for k in range(1 + w):
            uni[k].update(t)
            pairs[k].update(zip(t, t[1:]))
    n, g, prior = sum(uni[0].values()), sum(uni[1].values()), lm_score.PRIOR
    share = [lambda b: uni[0][b] / n, lambda b: (uni[1][b] + prior * uni[0][b] / n) / (g + prior)]
    want = Counter()
    for r, t in zip(rows, texts):
        loss = [0.0, 0.0]
        for k in (0, 1):
            for i, b in enumerate(t):
                p = share[k](b)
                loss[k] += -round(10_000 * np.log(p)) if i == 0 else round(10_000 * np.log(uni[k][t[i - 1]] + prior)) - round(10_000 * np.log(pairs[k][t[i - 1], b] + prior * p))
        want[r.doc_id, len(t), *((None, None) if not t else (int(loss[k]) * 100 // len(t) / 1_000_000 for k in (1, 0)))] += 1
    assert Counter((r.doc_id, r.n_words, r.target_loss, r.background_loss) for r in found) == want
    if broadcast_rows:
        assert lm_score.cross_entropy_difference(empty, target).count() == 0
        alone = lm_score.cross_entropy_difference(docs, empty.select("doc_id")).collect()
        assert len(alone) == len(rows) and all((r.difference is None) == (r.n_words == 0) for r in alone)


def plain_statistics(text):
    data = (text or "").encode()
    ws = [w for w in re.split(rb"[\x20\x09-\x0d]+", data) if w]
    n, size = max(len(ws), 1), max(len(data), 1)
    lines = [x for x in data.split(b"\n") if x]
    grams = [tuple(ws[i : i + 5]) for i in range(len(ws) - 4)]
    times = Counter(grams)
    classes = {"upper": range(65, 91), "digit": b"0123456789", "exclaim": b"!?", "bar": b"|", "symbol": b"#*$%&|<>", "stop": b".,;:", "wide": range(128, 256), "feed": b"\n"}
    return {
        "n_words": len(ws), "n_bytes": len(data), "word_bytes": sum(map(len, ws)) / n, "long_words": sum(len(w) > 12 for w in ws) / n, "short_words": sum(len(w) < 4 for w in ws) / n,
        "distinct_words": len(set(ws)) / n, "frequent_word": max(Counter(ws).values(), default=0) / n,
        "repeated_5grams": len({i + j for i, g in enumerate(grams) if times[g] > 1 for j in range(5)}) / n,
        "repeated_lines": sum(x in lines[:i] for i, x in enumerate(lines)) / max(len(lines), 1), "lines_per_word": len(lines) / n,
        "bare_words": sum(not re.search(rb"[A-Za-z\x80-\xff]", w) for w in ws) / n,
        **{f"{c}_share": sum(b in set(of) for b in data) / size for c, of in classes.items()},
    }


def test_statistics_match_plain_counts(docs):
    texts = [r.text for r in docs.select("text").collect()]
    found = rules.measure(*buffers.utf8(pa.array(texts, pa.string())))
    assert list(found) == rules.STATISTICS
    for i, t in enumerate(texts):
        want = plain_statistics(t)
        assert {s: pytest.approx(found[s][i]) for s in rules.STATISTICS} == want, t


def test_the_fit_takes_the_rows_whose_hashes_are_smallest(spark):
    labels = spark.createDataFrame([(i, i % 2) for i in range(400)], "doc_id long, quality int")
    stats = labels.select("doc_id", *[(F.col("doc_id") % 2).cast("double").alias(s) for s in rules.STATISTICS])
    seen = []
    fit = rules.fit
    try:
        rules.fit = lambda x, y: seen.append(len(y)) or fit(x, y)
        for rows in (10, 60, 1000):
            rules.learn(stats, labels, rows)
        rules.learn(stats, labels.where("doc_id = 1").union(spark.createDataFrame([(10_000 + i, 1) for i in range(500)], "doc_id long, quality int")), 10)
    finally:
        rules.fit = fit
    assert seen[:2] == [10, 60] and 200 < seen[2] < 400 and seen[3] <= 1


def test_rules_compile_to_what_they_predict(spark):
    r = np.random.default_rng(0)
    x = {s: r.random(3000) for s in ("a", "b", "c")}
    y = ((x["a"] > 0.5) & (x["b"] < 0.3) | (x["c"] > 0.9)).astype(float)
    model = rules.fit(x, y)
    p = model.predict(x)
    assert ((p > 0.5) == (y > 0)).mean() > 0.97
    assert 0 < len(model.weights) < 150
    rows = spark.createDataFrame([tuple(map(float, t)) for t in zip(*x.values())], "a double, b double, c double")
    got = [q.s for q in rows.select(model.score().alias("s")).collect()]
    assert np.allclose(got, p)


def test_classifier_on_held_out_rows(spark, docs, empty):
    sf = "/root/testdata/sf0.01"
    found = registry.op2_rule_ensemble(spark, sf).join(registry.table(spark, sf, "labels"), "doc_id").where("held_out").collect()
    assert sum((r.predicted == 1) == (r.quality == 1) for r in found) / len(found) > 0.9
    labels = spark.createDataFrame([(1, 1)], "doc_id long, quality int")
    assert rules.classify(docs, labels.where("false")).where("score = 0.5").count() == docs.count()
    assert rules.classify(empty, labels).count() == 0
    again = rules.classify(docs.select("doc_id", "text"), labels).where("score is null or predicted is null or held_out is null")
    assert again.count() == 0


def test_language_models_know_every_word(spark):
    """Two texts that differ in one rare word get different losses, however many words are more frequent."""
    common = [f"w{i} w{i}" for i in range(1500)]
    texts = [" ".join(common), "seldom rare w1", "seldom other w1", "seldom rare w1"]
    rows = [(i, t, "en", "s", None, "x", "y", "z", "k") for i, t in enumerate(texts)]
    frame = spark.createDataFrame(rows, SCHEMA)
    found = {r.doc_id: r for r in lm_score.cross_entropy_difference(frame, frame.where("doc_id = 1").select("doc_id")).collect()}
    assert found[1].difference < found[2].difference and found[1].difference == found[3].difference
    assert found[0].n_words == 3000 and found[1].n_words == 3


def test_histograms_keep_all_similar_sets_and_few_others():
    """Long sets, whose fingerprints are as far apart as any; one on the threshold; none, and one of a place's full byte."""
    import pyarrow as pa

    rng = np.random.default_rng(1)
    pairs = []
    for n in (1, 40, 900, 3_000, 12_000):
        base = rng.integers(0, 1 << 63, n + n // 4, dtype=np.uint64)
        pairs += [(base[: n + n // 8], base[n // 8 :]), (base[:n], base[:n]), (base[:n], base), (base[:n], rng.integers(0, 1 << 63, n, dtype=np.uint64))]
    full = np.arange(300, dtype=np.uint64) << np.uint64(30)
    pairs += [(full, full[:270]), (full[:256], full[:1]), (base[:0], base[:0])]
    columns = [[near_copies._histogram(x) for x in side] for side in zip(*pairs)] + [[len(x) for x in side] for side in zip(*pairs)]
    ids = list(range(len(pairs)))
    batch = pa.RecordBatch.from_arrays([pa.array(ids), pa.array(ids), *map(pa.array, columns)], names=list("abcdef"))
    kept = {x for out in near_copies._near_in_places(0.8)(iter([batch])) for x in out.column(0).to_pylist()}
    share = [len(np.intersect1d(x, y)) / max(1, len(np.union1d(x, y))) for x, y in pairs]
    assert kept >= {k for k, x in enumerate(share) if x >= 0.8}
    assert sum(x >= 0.8 for x in share) > 9 and not kept & {k for k, x in enumerate(share) if x < 0.1 and len(pairs[k][0]) > 500}


def test_shingles_where_the_same_nodes_meet_are_looked_at_once(spark):
    """Pipeline, near_dedup: no pair is lost, and a passage that three texts share brings forth each pair once."""
    meetings = {**{g: (1, 2, 3) for g in range(20)}, 20: (1, 2), 21: (3, 4), 22: (3, 4)}
    rows = [(g, node, node, min(nodes), 10, *[0] * near_copies.LANES) for g, nodes in meetings.items() for node in nodes]
    here = spark.createDataFrame(rows, ", ".join(f"{c} long" for c in ("gram", "node", "root", "main", "n", *(f"w{k}" for k in range(near_copies.LANES)))))
    left = near_copies.one_of_each_meeting(here).select("gram", "node").collect()
    assert sorted(r.node for r in left) == [1, 1, 2, 2, 3, 3, 4] and len({r.gram for r in left}) == 3
    got = sorted((r.a, r.b) for r in near_copies.remaining_pairs(here).collect())
    assert got == sorted({(a, b) for nodes in meetings.values() for a in nodes for b in nodes if a > b})
