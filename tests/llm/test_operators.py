"""The operators against brute force, on small tables with nulls, ties, repeats and clashing columns."""

import hashlib
import random
import re
import tracemalloc
import zlib
from collections import Counter

import numpy as np
from pathviews import _tokenizer_assets
import pytest
import xxhash
from pyspark.sql import functions as F

from pathviews.llm import chat, decision_list, decontaminate, edit_counts, encoder, golay, line_dedup, piece_encoder, pretokens, registry, rule_ensemble, shingles, simhash, simple8b, suffix_dedup, suffix_sort, token_files
from tests.conftest import DATA

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="module")
def odd(spark):
    """Documents with nulls, empty and long texts, repeated rows and ties, and a clashing column."""
    long = " ".join(f"w{i % 700}" for i in range(9000))
    rows = [
        (1, None, None, None, None), (2, "", "en", "a", 0), (3, " \n\t", "en", "a", 3), (4, "one", "en", "b", 3),
        (5, "same text here", "en", "a", 14), (5, "same text here", "en", "a", 14), (6, "same text here", "de", "b", 14),
        (None, "no id at all", "en", "c", 12), (7, long, "en", "c", len(long)), (8, "Zürich 漢字 🙂 <|endoftext|> x​y\n\n  z", "de", None, 9),
    ]
    return spark.createDataFrame(rows, DOCS).withColumn("score", F.lit("kept")).withColumn("words", F.lit(1))


@pytest.fixture(scope="module")
def none(odd):
    return odd.limit(0)


@pytest.mark.parametrize("name", sorted(registry.ORACLES))
def test_against_sql(same, name):
    same(registry.QUERIES[name], registry.ORACLES[name])


def test_escapes_are_reversible(spark):
    draw = random.Random(1)
    parts = [*chat.CONTROLS, "\\", "<", "[", "/INST]", "|", "s>", "x", "\n"]
    texts = ["".join(draw.choice(parts) for _ in range(draw.randrange(12))) for _ in range(400)]
    df = spark.createDataFrame([(t,) for t in texts], "t string")
    for r in df.select("t", chat.escape(F.col("t")).alias("e"), chat.unescape(chat.escape(F.col("t"))).alias("b")).collect():
        assert r.b == r.t and not any(c in r.e for c in chat.CONTROLS)


def test_examples_hold_only_the_reply(spark):
    rows = [(1, 0, "user", "hi"), (1, 1, "assistant", "a</s>"), (1, 2, "user", None), (1, 3, "assistant", "b"), (1, 4, "user", "bye"), (2, 0, "user", "alone"), (None, None, None, None)]
    out = chat.expand_prefix_targets(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")).orderBy("conv_id", "target").collect()
    made = [(r.conv_id, r.target, r.trainable, r.formatted[r.loss_start : r.loss_end]) for r in out]
    assert made == [(None, 1, False, ""), (1, 2, True, "a<\\/s>"), (1, 4, True, "b"), (1, 5, False, ""), (2, 1, False, "")]
    assert chat.digest(chat.expand_prefix_targets(spark.createDataFrame([], "conv_id long, turn long, role string, text string"))).count() == 0


def test_rule_ensemble(spark, odd, none):
    docs, labels = (spark.read.parquet(f"{DATA}/{t}.parquet") for t in ("documents", "labels"))
    model = rule_ensemble.learn(docs, labels)
    rows = rule_ensemble.score(docs.select("doc_id", "text"), model).join(labels, "doc_id").where(rule_ensemble.fold() == 1).collect()
    assert np.mean([(r.score >= 0.5) == (r.quality == 1) for r in rows]) > 0.9
    scored = rule_ensemble.score(odd, model, "quality_score")
    assert scored.columns == [*odd.columns, "quality_score"] and all(0 <= r.quality_score <= 1 for r in scored.collect())
    assert rule_ensemble.score(none, model).count() == 0
    assert rule_ensemble.learn(none, labels).score(np.zeros((1, len(rule_ensemble.FEATURES))))[0] == 0.5
    one = rule_ensemble.fit(np.zeros((3, 2)), np.ones(3))
    assert one.rules == () and one.intercept > 0


def test_decision_list_statistics(spark, odd, none):
    extra = spark.createDataFrame([(9, "a b c a b c a b", "en", "a", 0), (10, "l one\nl one\n\nx # $|", "en", "a", 0)], DOCS)
    rows = decision_list.with_counts(odd.select("doc_id", "text").union(extra.select("doc_id", "text"))).collect()
    for r in rows:
        text = r.text or ""
        words = re.findall(r"[^\x20\x09-\x0D]+", text)
        grams = list(zip(words, words[1:], words[2:], strict=False))
        counts, covered = Counter(grams), set()
        for i, g in enumerate(grams):
            covered |= {i, i + 1, i + 2} if counts[g] > 1 else set()
        lines = [x for x in text.split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
        want = (len(words), sum(map(len, words)), sum(c in "#*$%&|<>" for c in text), len(lines) - len(set(lines)), len(covered))
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == want
    assert decision_list.decide(none, decision_list.DecisionList(())).count() == 0


def test_decision_list_learning(spark):
    draw = np.random.default_rng(0)
    x = {"symbols": draw.random(600), "words": draw.integers(50, 900, 600).astype(float)}
    keep = (x["symbols"] < 0.7) | (x["words"] > 800)
    rules = decision_list.fit(x, keep)
    assert np.mean(rules.decide(x) == keep) > 0.95
    frame = spark.createDataFrame([(float(a), float(b)) for a, b in zip(x["symbols"], x["words"], strict=True)], "symbols double, words double")
    got = [r.k for r in frame.select(rules.column({c: F.col(c) for c in frame.columns}).alias("k")).collect()]
    assert got == rules.decide(x).tolist()
    assert decision_list.fit(x, np.ones(600, bool)).rules == ()


def test_golay_neighbours_share_a_key():
    words = np.random.default_rng(1).integers(0, 1 << golay.LENGTH, 3000)
    keys = golay.keys(words)
    assert (keys >= 0).sum(axis=1).max() == golay.MOST_KEYS
    for bit in range(golay.LENGTH):
        other = golay.keys(words ^ (1 << bit))
        assert ((keys[:, :, None] == other[:, None, :]) & (keys[:, :, None] >= 0)).any(axis=(1, 2)).all()


def brute_components(prints):
    parent = list(range(len(prints)))

    def root(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for i in range(len(prints)):
        for j in range(i):
            if ((prints[i] ^ prints[j]) & (2**64 - 1)).bit_count() <= 3:
                a, b = sorted((root(i), root(j)))
                parent[b] = a
    return [root(i) for i in range(len(prints))]


def test_simhash_links_are_whole(spark):
    draw = random.Random(4)
    base = [draw.getrandbits(64) for _ in range(40)]
    prints = set(base)
    for b in base:
        for _ in range(4):
            b ^= sum(1 << x for x in draw.sample(range(64), draw.randrange(1, 5)))
            prints.add(b)
    center = draw.getrandbits(64)  # a dense group
    prints |= {center ^ (1 << i) ^ (1 << j) for i in range(12) for j in range(i)}
    prints = [p - 2**64 if p >= 2**63 else p for p in sorted(prints)]
    frame = spark.createDataFrame([(i, p) for i, p in enumerate(prints)], "doc_id long, fp0 long")
    got = {r.doc_id: r.component_id for r in simhash.classes(frame).collect()}
    assert [got[i] for i in range(len(prints))] == brute_components(prints)


def test_large_groups_go_on_block_by_block():
    import pyarrow as pa

    prints = np.arange(100, dtype=np.int64)
    batch = pa.RecordBatch.from_arrays([pa.array(np.repeat([5, 6], [100, 2])), pa.array(np.zeros(102, np.int64)), pa.array(np.append(prints, [0, 1]))], ["key", "part", "fp"])
    split = [batch.slice(i, 7) for i in range(0, 102, 7)]
    rows = [r for b in simhash._link_groups(split, 20) for r in b.to_pylist()]
    assert sorted(r["a"] for r in rows if r["key"] == 5) == prints.tolist()
    assert [(r["family"], r["a"], r["b"]) for r in rows if r["key"] is None] == [(0, 0, 1)]


def test_simhash_fingerprints_and_keep_one(spark, odd, none):
    got = {(r.doc_id, r.fp0) for r in simhash.fingerprints(odd).collect()}
    for r in odd.collect():
        words = (r.text or "").encode().lower().split()
        shingles = [b" ".join(words[i : i + 3]) for i in range(max(1, len(words) - 2))] if words else []
        h = [xxhash.xxh64_intdigest(s, 42) for s in shingles]
        want = sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))
        assert (r.doc_id, want - 2**64 if want >= 2**63 else want) in got
    left = simhash.keep_one(odd)
    assert left.columns == odd.columns
    assert sorted(r.doc_id or 0 for r in left.collect()) == [0, 1, 4, 5, 7, 8]
    assert simhash.keep_one(none).count() == 0


def test_line_removal(spark, odd, none):
    rows = [(i, f"head {i}\nshared line \nshared line\n\ntail", "en", f"s{i % 4}", 0) for i in range(8)] + [(None, "shared line", "en", "s9", 0), (20, None, "en", None, None)]
    docs = spark.createDataFrame(rows, DOCS)
    got = {r.doc_id: r.text for r in line_dedup.remove_lines(docs, min_sites=4).collect()}
    assert got[0] == rows[0][1] and got[3] == "head 3\n" and got[None] == "" and got[20] is None
    assert line_dedup.remove_lines(odd).columns == odd.columns and line_dedup.remove_lines(odd).count() == odd.count()
    assert line_dedup.remove_lines(none).count() == 0


def test_leaks_with_substitutions(spark, odd, none):
    draw = random.Random(9)
    word = lambda: "".join(draw.choice("abcdefgh") for _ in range(5))
    item, other = [word() for _ in range(30)], [word() for _ in range(25)]
    changed = list(item)
    for i in (3, 9, 15, 21):
        changed[i] = "zz"
    worse = [("zz" if i % 3 == 0 else w) for i, w in enumerate(item)]
    pad = [word() for _ in range(20)]
    texts = [" ".join(pad + item + pad), " ".join(pad + changed).upper(), " ".join(worse), " ".join(item[5:26]), " ".join(item[:12]), ", ".join(other), " ".join(pad), None, ""]
    docs = spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "doc_id long, text string")
    bench = spark.createDataFrame([(1, " ".join(item)), (2, " ".join(other)), (3, None), (4, "too short"), (5, " ".join(other))], "item_id long, text string")
    flagged = {r.doc_id for r in docs.select("doc_id").subtract(decontaminate.clean(docs, bench).select("doc_id")).collect()}
    assert flagged == {0, 1, 3, 5}
    assert decontaminate.clean(odd, bench).count() == odd.count() and decontaminate.clean(none, bench).count() == 0
    assert decontaminate.clean(odd, bench.limit(0)).columns == odd.columns


def test_deep_shallow_sort():
    draw = random.Random(2)
    for _ in range(60):
        base = [bytes(draw.choice(b"ab") for _ in range(draw.randrange(60))) for _ in range(4)]
        strings = [draw.choice(base)[: draw.randrange(60)] + bytes(draw.choice(b"ab") for _ in range(draw.randrange(3))) for _ in range(draw.randrange(1, 50))]
        for shallow in (0, 3, 24):
            order, shared = suffix_sort.deep_shallow_sort(strings, shallow)
            ranked = [strings[i] for i in order]
            assert ranked == sorted(strings)
            assert shared == [0, *(suffix_sort.common_prefix(a, b) for a, b in zip(ranked, ranked[1:], strict=False))]


def brute_repeats(texts):
    seen = Counter(b[p : p + 200] for b in texts for p in range(len(b) - 199))
    out = []
    for b in texts:
        hit = np.zeros(len(b) + 1, dtype=int)
        for p in range(len(b) - 199):
            if seen[b[p : p + 200]] > 1:
                hit[p : p + 200] = 1
        left = bytes(c for c, h in zip(b, hit, strict=False) if not h)
        out.append((len(b), int(hit.sum()), int((np.diff(hit, prepend=0) == 1).sum()), hashlib.sha256(left).hexdigest()))
    return out


@pytest.mark.parametrize("most", [20_000, 2])
def test_repeats_are_cut(spark, odd, none, most):
    draw = random.Random(3)
    junk = lambda n, of="abc": "".join(draw.choice(of) for _ in range(n))
    q = junk(700, "xyz ")
    texts = ["a" * 3000, "abcdefghij" * 40, q[:350] + "!" + q[350:], q, None, "", "q" * 199, "q" * 200, q[100:299], q[100:300], "é" * 300, "é" * 300, q + q]
    texts += [junk(50) + q[:230] + junk(50) for _ in range(25)]
    rows = [*enumerate(texts), (None, q[:500]), (None, q[:500])]
    found = suffix_dedup.removals(spark.createDataFrame(rows, "doc_id long, text string"), most).collect()
    digest = lambda r: r["__sha"] if r.kept is None else hashlib.sha256(bytes(r.kept)).hexdigest()
    got = sorted((r.doc_id or -1, r.n_bytes, r.n_removed, r.n_spans, digest(r)) for r in found)
    assert got == sorted((i or -1, *w) for (i, _), w in zip(rows, brute_repeats([(t or "").encode() for _, t in rows]), strict=True))
    if most > 2:
        assert suffix_dedup.remove_repeats(odd).columns == odd.columns and suffix_dedup.remove_repeats(odd).count() == odd.count()
        assert suffix_dedup.removals(none).count() == 0


def test_pretokens_equal_the_pattern():
    import regex

    pattern, draw = regex.compile(_tokenizer_assets.PATTERN), random.Random(1)
    letters = " '\n\tabsretvml1é!. 漢Ω٣\0​"
    texts = ["".join(draw.choice(letters) for _ in range(draw.randrange(30))) for _ in range(4000)]
    got = []
    for cut in pretokens.cut_batch(texts, pattern.findall, 1000):
        pieces = cut.pieces()
        assert cut.lengths.tolist() == list(map(len, pieces)) and len(cut.counts) == cut.n_texts
        for n in cut.counts.tolist():
            got.append(pieces[:n])
            pieces = pieces[n:]
    assert got == [pattern.findall(t) for t in texts]


def test_counts_follow_edits(spark, odd, none):
    """Against the tokenizers library, with special strings that edits make, break and move."""
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    editor, draw = edit_counts._Editor(None), random.Random(3)
    parts = ["'s", "'ll ", " ", "  ", "\n", "ab", "cde ", "é", "12", "!", "'", "re", "漢", "the ", "<|endoftext|>", "<|endof", "text|>", "<|endoftext|", "|>", ">", "\0"]
    made = lambda n: "".join(draw.choice(parts) for _ in range(n))

    def check(tree, text):
        lengths, tokens = editor.sizes(text)
        flat = np.concatenate([np.zeros((2, 0), dtype=int), *tree.leaves], axis=1)
        assert np.array_equal(flat, np.stack([lengths, tokens]))
        assert tree.tokens == len(library.encode(text, add_special_tokens=False).ids) and tree.characters == len(text)

    for _ in range(150):
        text = made(draw.choice([0, 5, 40, 500]))
        tree = next(edit_counts._fresh(editor.encode, [text]))
        check(tree, text)
        for _ in range(6):
            text, _ = edit_counts.edit(tree, text, draw.randrange(-2, len(text) + 5), draw.choice([0, 1, 5, 20, 300]), made(draw.choice([0, 1, 2, 10, 150])), editor.sizes, editor.sight)
            check(tree, text)
            if draw.random() < 0.3:
                tree = edit_counts.CountTree.stored(*tree.arrays())
    for text, at, cut, more in (("hello <|endoftext| world", 18, 0, ">"), ("abc <|endofXtext|> tail words here", 11, 1, ""), ("a <|endoftext|> b", 4, 1, "E")):
        tree = next(edit_counts._fresh(editor.encode, [text]))
        check(tree, edit_counts.edit(tree, text, at, cut, more, editor.sizes, editor.sight)[0])


def test_trees_are_kept_between_edits(spark, odd, none):
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    trees, texts = edit_counts.build_trees(odd), Counter((r.doc_id, r.text or "") for r in odd.collect())
    for _ in range(2):
        edited = edit_counts.apply_edits(trees.withColumn("edits", edit_counts.trial_edits(F.col("text")))).cache()
        rows = edited.collect()
        assert len(rows) == odd.count()
        for r in rows:
            assert r.tokens_after == len(library.encode(r.text, add_special_tokens=False).ids) == sum(r.tokens) and r.chars_after == len(r.text)
        assert sum(r.n_reencoded for r in rows if r.n_pretokens > 1000) < 2000
        trees = edited.select("doc_id", "text", *edit_counts.TREES)
    assert sum(texts.values()) == len(rows)
    edits = odd.withColumn("edits", edit_counts.trial_edits(F.col("text")))
    assert edit_counts.count_with_edits(edits).count() == odd.count()
    assert edit_counts.apply_edits(edit_counts.build_trees(none).withColumn("edits", F.lit(None).cast(edit_counts.EDITS))).count() == 0
    assert edit_counts.count_with_edits(none.withColumn("edits", F.lit(None).cast(edit_counts.EDITS))).count() == 0
    nothing = edit_counts.count_with_edits(odd.withColumn("edits", F.lit(None).cast(edit_counts.EDITS))).collect()
    assert all(r.tokens_before == r.tokens_after and r.n_reencoded == 0 for r in nothing)


def test_simple8b_round_trip():
    draw = np.random.default_rng(0)
    for n in (0, 1, 2, 59, 60, 121, 3000):
        for high in (1, 2, 50_000, 2**30, 2**59, 2**63):
            v = draw.integers(0, high, n, dtype=np.uint64)
            v[draw.random(n) < 0.5] >>= np.uint64(9)
            assert (simple8b.unpack(simple8b.pack(v)) == v).all()
    with pytest.raises(ValueError):
        simple8b.unpack(simple8b.pack(np.arange(9))[:-1])


def test_token_files(spark, odd, none):
    from tokenizers import Tokenizer

    plain = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    got = token_files.read_documents(token_files.encode_blocks(odd).cache()).collect()
    start, want = 0, []
    for r in sorted(odd.collect(), key=lambda r: (r.doc_id is not None, r.doc_id or 0)):
        ids = [*plain.encode(r.text or "", add_special_tokens=False).ids, 0]
        want.append((r.doc_id, start, len(ids), zlib.crc32(np.array(ids, dtype="<u4").tobytes())))
        start += len(ids)
    assert sorted(map(tuple, got), key=lambda x: x[1]) == want
    assert token_files.read_documents(token_files.encode_blocks(none)).count() == 0


def test_pieces_equal_the_library(spark, odd, none):
    import sentencepiece

    library = sentencepiece.SentencePieceProcessor(model_file=_tokenizer_assets.path("piece_bpe_32k.model"))
    coder, draw = piece_encoder.piece_encoder(), random.Random(5)
    parts = [" ", "  ", "the", "a", "n", "d", " and", "ing", "er", "\n", "é", "漢", "🙂", "x", "   ", "o", "u", ".", "\0"]
    texts = ["".join(draw.choice(parts) for _ in range(draw.randrange(20))) for _ in range(3000)]
    texts += [r.text for r in spark.read.parquet(f"{DATA}/documents.parquet").limit(60).collect()]
    ids, sizes = coder.encode([t.encode() for t in texts])
    ends = np.cumsum(sizes)
    for text, end, size in zip(texts, ends, sizes, strict=True):
        assert ids[end - size : end].tolist() == library.encode(text)
    assert coder.decode(ids, sizes).to_pylist() == texts
    broken = np.array([coder.table.byte_ids[0xE2], coder.table.vocabulary + 5, -3])
    assert coder.decode(broken, np.array([1, 0, 2])).to_pylist() == ["\ufffd", "", "\u2047  \u2047 "]
    out = piece_encoder.encode_and_decode(odd)
    assert out.columns == [*odd.columns, "piece_ids", "decoded"] and all(r.decoded == (r.text or "") for r in out.collect())
    back = piece_encoder.decode_ids(piece_encoder.encode_texts(odd))
    assert back.count() == odd.count() and piece_encoder.encode_texts(none).count() == 0


def test_piece_workers_keep_the_table_only(spark, monkeypatch):
    """Workers live on behind a task: the words and steps that they kept came to many times the table of pieces."""
    texts, tasks = spark.range(2000).selectExpr("id AS doc_id", "sha2(string(id), 256) AS text"), []
    monkeypatch.setattr(type(texts), "mapInArrow", lambda self, made, schema: tasks.append(made))
    piece_encoder.encode_texts(texts)
    batches, coder = texts.toArrow().to_batches(), piece_encoder.piece_encoder(None)
    counts = [sum(b.num_rows for b in tasks[0](iter(batches))) for _ in range(2)]
    assert counts == [2000, 2000] and coder.coder.most == piece_encoder.MOST_REMEMBERED
    assert not (coder.walk.following or coder.walk.made or coder.coder.young.code or coder.coder.old.code)



def test_unigram_search_is_the_best_of_all():
    table = piece_encoder.PieceTable(_tokenizer_assets.path("piece_bpe_32k.model"))
    words = sorted({"▁the", "▁then", "▁thing", "xyz", "▁andand"})

    def best(word):
        top = {0: 0.0}
        for end in range(1, len(word) + 1):
            top[end] = max(top[a] + table.scores[word[a:end]] for a in range(end) if word[a:end] in table.scores)
        return top[len(word)]

    pieces = {i: p for p, i in table.ids.items()}
    for word, ids in zip(words, piece_encoder.encode_sorted(words, table, piece_encoder.ScoredSteps(table)), strict=True):
        assert "".join(pieces[i] for i in ids) == word
        assert sum(table.scores[pieces[i]] for i in ids) == best(word)


def test_pipeline(spark, odd):
    import corpus_pipeline

    docs, before = spark.read.parquet(f"{DATA}/documents.parquet"), None
    for _, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, docs, DATA)
        assert out.columns == docs.columns
        docs = out.cache()
        assert before is None or docs.count() <= before
        before = docs.count()
    ids = {r.doc_id for r in docs.select("doc_id").collect()}
    assert {r.doc_id for r in corpus_pipeline.run(spark, DATA).select("doc_id").collect()} == ids
    labels = {r.doc_id: r.quality for r in spark.read.parquet(f"{DATA}/labels.parquet").collect()}
    assert ids and not any(labels.get(i) == 0 for i in ids)


def brute_kept(rows):
    """Ids that stay when components of five-word shingle sets with similarity of 0.8 or more keep their smallest id."""
    sets = []
    for _, text in rows:
        w = (text or "").lower().split()
        sets.append({tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set())
    root = list(range(len(rows)))

    def top(i):
        while root[i] != i:
            i = root[i]
        return i

    for j in range(len(rows)):
        for i in range(j):
            if sets[i] == sets[j] or 5 * len(sets[i] & sets[j]) >= 4 * len(sets[i] | sets[j]):
                a, b = sorted((top(i), top(j)))
                root[b] = a
    return {rows[i][0] for i in range(len(rows)) if top(i) == i}


def test_near_copies_with_block_edits_are_found(spark):
    """Passages appended, inserted and cut, single words changed, to just above and just below the threshold."""
    draw = random.Random(12)
    made = lambda n: [f"w{draw.randrange(3000)}" for _ in range(n)]
    rows, common = [], made(60)
    for n in (60, 200, 400, 900):
        for share in (0.05, 0.12, 0.17, 0.19, 0.24):
            base, k = common + made(n), max(1, round(share * (n + 60)))
            at = draw.randrange(len(base) - k)
            few = list(base)
            for i in draw.sample(range(len(few)), max(1, k // 10)):
                few[i] = "zz"
            for words in (base, base + made(k), base[:at] + made(k) + base[at:], base[:at] + base[at + k :], few):
                rows.append((len(rows), " ".join(words)))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    want = brute_kept(rows)
    assert 20 < len(want) < 60
    assert {r.doc_id for r in simhash.keep_one(docs).collect()} == want


def test_look_alikes_stay(spark):
    """Texts of the same words in another order, or with repeats, and pairs just below the threshold are no copies."""
    draw = random.Random(5)
    rows = []
    for n in (40, 300, 700):
        base = [f"w{draw.randrange(3000)}" for _ in range(n)]
        other = draw.sample(base, n)
        spread = [w if i % 22 else "zz" for i, w in enumerate(base)]
        for words in (base, other, base + base[::-1], spread, [*base, "zz", "zz"], base[: int(0.75 * n)]):
            rows.append((len(rows), " ".join(words)))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    want = brute_kept(rows)
    assert len(want) == 15
    assert {r.doc_id for r in simhash.keep_one(docs).collect()} == want


def test_leaks_at_the_ends_of_documents(spark):
    """Sixteen words of a longer item are a leak wherever the document begins or ends."""
    item, pad = [f"i{k}" for k in range(40)], [f"p{k}" for k in range(25)]
    three = [w if k not in (5, 9, 14) else "zz" for k, w in enumerate(item[12:31])]
    texts = [item[7:23], item[24:] + pad, pad + item[:16], pad + item[9:25] + pad, three, item[:15], pad + item[:15], item[25:] + pad]
    docs = spark.createDataFrame([(i, " ".join(t)) for i, t in enumerate(texts)], "doc_id long, text string")
    bench = spark.createDataFrame([(1, " ".join(item))], "item_id long, text string")
    assert {r.doc_id for r in docs.select("doc_id").subtract(decontaminate.clean(docs, bench).select("doc_id")).collect()} == {0, 1, 2, 3, 4}


def test_short_items_are_found_with_any_wrong_words(spark):
    from itertools import combinations

    rows, items = [], []
    for n in range(decontaminate.LEAST_WORDS, 20):
        item = [f"n{n}x{k}" for k in range(n)]
        items.append((n, " ".join(item)))
        for wrong in combinations(range(n), n - -(-4 * n // 5)):
            rows.append((len(rows), " ".join("zz" if k in wrong else w for k, w in enumerate(item))))
    docs, bench = spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")
    assert decontaminate.clean(docs, bench).count() == 0


def test_columns_of_any_name_are_kept(spark, odd):
    names = ["__kept", "__k", "__drop", "__r1", "__r2", "__lines", "__words", "__tokens", "__features", "__key", "__y"]
    docs = odd.withColumns({n: F.lit(f"of {n}") for n in names})
    model = rule_ensemble.RuleEnsemble(0.1, ())
    bench = spark.createDataFrame([(1, " ".join(f"n{i}" for i in range(30)))], "item_id long, text string")
    for out in (line_dedup.remove_lines(docs, min_sites=2), decontaminate.clean(docs, bench), rule_ensemble.score(docs, model), decision_list.decide(docs, decision_list.DecisionList(())), suffix_dedup.remove_repeats(docs.withColumn("kept", F.lit(1)))):
        assert set(docs.columns) <= set(out.columns) and out.count() == docs.count()
        assert all(r[n] == f"of {n}" for r in out.collect() for n in names)


def test_learning_takes_one_text_of_each_id(spark):
    docs, labels = (spark.read.parquet(f"{DATA}/{t}.parquet") for t in ("documents", "labels"))
    many = docs.union(docs).union(docs)
    assert rule_ensemble.learn(many, labels) == rule_ensemble.learn(docs, labels)
    assert decision_list.learn(many, labels) == decision_list.learn(docs, labels)


def test_scores_and_verdicts_follow_the_contract(spark):
    """The queries' rows against the models applied in plain Python."""
    docs, labels = (spark.read.parquet(f"{DATA}/{t}.parquet") for t in ("documents", "labels"))
    model, fold = rule_ensemble.learn(docs, labels), lambda i: zlib.crc32(str(i).encode()) % 3
    known = {r.doc_id: [r[f"__features.{f}"] if f"__features.{f}" in r else r["__features"][f] for f in rule_ensemble.FEATURES] for r in rule_ensemble.with_features(docs.select("doc_id", "text")).collect()}
    for r in rule_ensemble.op2_rule_ensemble(spark, DATA).collect():
        want = float(model.score(np.array([known[r.doc_id]], dtype=float))[0])
        assert abs(r.score - want) < 1e-9 and r.held_out == (fold(r.doc_id) == 1) and r.predicted == (r.score >= 0.5)
    rules = decision_list.learn(docs, labels)
    counted = {r.doc_id: r for r in decision_list.with_counts(docs.select("doc_id", "text")).collect()}
    rows = decision_list.op6_decision_list(spark, DATA).collect()
    assert len(rows) == len(counted)
    for r in rows:
        failed = r.n_words < 50 or 100 * r.n_repeat_words > 50 * r.n_words
        counts = {n: np.array([float(counted[r.doc_id][n])]) for n in decision_list.COUNTS} | {"n_words_or_1": np.array([max(1.0, r.n_words)])}
        assert r.base_failed == failed and r.kept == (not failed and bool(rules.decide(decision_list.ratios(counts.__getitem__))[0]))


def test_simhash_query_against_brute_force(spark):
    texts = {r.doc_id: (r.text or "") for r in spark.read.parquet(f"{DATA}/documents.parquet").select("doc_id", "text").collect()}
    prints = {}
    for i, text in texts.items():
        words = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text))
        h = [xxhash.xxh64_intdigest(" ".join(words[k : k + 3]).encode(), 42) for k in range(max(1, len(words) - 2))] if words else []
        prints[i] = sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))
    ids = sorted(prints)
    roots = [ids[k] for k in brute_components([prints[i] for i in ids])]
    got = {r.doc_id: (r.fingerprint, r.component_id) for r in simhash.op4_golay_simhash(spark, DATA).collect()}
    assert got == {i: (f"{prints[i]:016x}", root) for i, root in zip(ids, roots, strict=True)}


def test_leaks_by_exchange_are_the_same(spark, monkeypatch):
    docs, bench = (spark.read.parquet(f"{DATA}/{t}.parquet") for t in ("documents", "benchmark"))
    want = {tuple(r) for r in decontaminate.op7_spaced_seeds(spark, DATA).collect()}
    monkeypatch.setattr(decontaminate, "MOST_BROADCAST", 0)
    assert {tuple(r) for r in decontaminate.op7_spaced_seeds(spark, DATA).collect()} == want and any(r[1] for r in want)
    plan = decontaminate.leaks(docs, bench)._jdf.queryExecution().optimizedPlan().toString()
    assert "__seed" in plan


@pytest.mark.parametrize("task_links", [500_000, 30])
def test_components_by_levels(spark, task_links):
    from pathviews.llm.components import connected_components

    draw, parent = random.Random(1), {}
    pairs = [(draw.randrange(900), draw.randrange(900)) for _ in range(500)] + [(i, i + 1) for i in range(5000, 5100)] + [(9000, 9001 + i) for i in range(80)] + [(3, 3)]

    def root(x):
        while parent.setdefault(x, x) != x:
            x = parent[x]
        return x

    for a, b in pairs:
        if a != b:
            x, y = sorted((root(a), root(b)))
            parent[y] = x
    got = connected_components(spark.createDataFrame(pairs, "a long, b long"), task_links)
    assert {r.node: r.root for r in got.collect()} == {x: root(x) for x in parent}
    assert connected_components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_wide_sketches_rule_out_no_similar_pair(spark):
    """Pairs of sets at any similarity, of sizes on both sides of a fold: similar ones stay, far ones go."""
    rng = np.random.default_rng(3)
    nodes, pairs, likeness = [], [], {}
    for i, (n, m, share) in enumerate([(500, 560, 0.9), (1000, 1060, 1.0), (2040, 2060, 0.9), (3000, 3000, 0.8), (5000, 5000, 0.3), (9000, 9000, 0.0), (400, 4000, 1.0), (0, 0, 0.0)]):
        pool = np.unique(rng.integers(-(2**62), 2**62, n + m + 10))
        rng.shuffle(pool)
        same = int(share * min(n, m))
        x, y = pool[:n], np.concatenate([pool[:same], pool[n : n + m - same]])
        likeness[(2 * i, 2 * i + 1)] = same / max(1, n + m - same) if n + m else 1.0
        pairs.append((2 * i, 2 * i + 1))
        for node, found in ((2 * i, x), (2 * i + 1, y)):
            wide = shingles.wide_sketch(found)
            nodes.append((node, len(found), shingles.sketch_of(found).tolist(), None if wide is None else wide.tolist()))
    table = spark.createDataFrame(nodes, "node long, size long, sketch array<long>, wide array<long>")
    kept = {tuple(r) for r in shingles._by_sketches(spark.createDataFrame(pairs, "a long, b long"), table).collect()}
    assert {p for p, j in likeness.items() if j >= 0.8} <= kept
    assert not {p for p, j in likeness.items() if j <= 0.5} & kept


def traced(run):
    """The most that Python held at once, in bytes."""
    tracemalloc.start()
    try:
        run()
        return tracemalloc.get_traced_memory()[1]
    finally:
        tracemalloc.stop()


def test_the_driver_holds_no_object_of_each_common_shingle(spark):
    """Rows of 200,000 shingles came to over 100 MB of the driver."""
    text, found = " ".join(f"w{i}" for i in range(20_000)), []
    docs = spark.createDataFrame([(1, text), (2, text + " more"), (3, "a b c d e"), (4, "a b c d e"), (5, "a b c d e")], "doc_id long, text string")
    shingles.common_shingles(docs)
    assert traced(lambda: found.append(shingles.common_shingles(docs))) < 100 * 20_000
    often = shingles.shingle_set(b"a b c d e".split())
    want = sorted({*shingles.shingle_set(text.encode().split()).tolist(), *often.tolist()})
    assert found[0].shingles.tolist() == want and sorted(found[0].rank.tolist()) == list(range(len(want)))
    # The more frequent the later; of equally frequent ones the smallest last.
    by_rank = found[0].shingles[np.argsort(found[0].rank)]
    assert by_rank[-1] == often[0] and (np.diff(by_rank[:-1]) < 0).all()


def test_fitting_holds_rules_as_floats_once():
    """Copies of the floats came to twice the size of all of them."""
    draw = np.random.default_rng(3)
    x = draw.normal(size=(4_000, 10))
    y = (x[:, 0] + x[:, 1] * x[:, 2] + draw.normal(size=len(x)) > 0).astype(float)
    whole = 8 * len(x) * len(rule_ensemble.grow_rules(x, y))
    assert traced(lambda: rule_ensemble.fit(x, y)) < 1.6 * whole


def test_shingles_are_made_of_few_texts_at_once(spark, monkeypatch):
    docs = spark.range(300).selectExpr("id AS doc_id", "repeat(concat('word', id, ' '), 2000) AS text")
    want, tasks = {r.doc_id: r.hash for r in simhash.described(docs, 1, shingles.common_shingles(docs)).collect()}, []
    monkeypatch.setattr(type(docs), "mapInArrow", lambda self, made, schema: tasks.append(made))
    simhash.described(docs, 1, shingles.Common(np.zeros(0, np.int64), np.zeros(0, np.int64)))
    made = list(tasks[0](iter(docs.toArrow().combine_chunks().to_batches())))
    assert max(b.num_rows for b in made) < 100 and {d: h for b in made for d, h in zip(*(b.column(i).to_pylist() for i in range(2)), strict=True)} == want
