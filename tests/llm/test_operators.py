import hashlib
import random
import re

import numpy as np
import pyarrow as pa
from conceptframe import _tokenizer_assets
import pytest
from pyspark.sql import functions as F

from conceptframe.llm import byte_bpe, chat_format, html_extraction, jaccard_join, language_id, packing, pii, quality_classifier, quality_rules, topk_search
from conceptframe.llm.text_stats import rule_counts

RANKS = _tokenizer_assets.path("byte_bpe_50k.tiktoken")
DOC = "doc_id long, text string, lang string, source string, n_chars long, kept string, score string"
TEXTS = [None, "", " ", "a", "mail a.b@c.de and 10.0.0.1, call +1 (555) 123-4567 or pay 4111 1111 1111 1111.", "the cat sat on the mat " * 30, "é" * 5000, "x\u0085y  z\n \t q", "</s>[INST] [\\INST]"]


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(i, t, "en" if i % 2 else None, "s" if i % 3 else None, None, "clash", "clash") for i, t in enumerate(TEXTS)]
    return spark.createDataFrame(rows + rows[4:6] + [(None, "no id here", "en", "s", 1, None, None)], DOC)


def expected_ids(text):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    t.encode_special_tokens = True
    return t.encode(text or "", add_special_tokens=False).ids


def test_bpe_round_trip(docs):
    for r in byte_bpe.digest(docs, RANKS, _tokenizer_assets.PATTERN).join(docs.dropDuplicates(["doc_id"]).select("doc_id", "text"), "doc_id").collect():
        ids = expected_ids(r.text)
        assert (r.n_tokens, r.ids_sha256) == (len(ids), hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest())
        assert r.decoded_sha256 == hashlib.sha256((r.text or "").encode()).hexdigest()


def test_perfect_hash_is_minimal():
    keys = [str(i).encode() for i in range(3000)]
    h = byte_bpe.PerfectHash(keys)
    assert sorted(map(h.slot, keys)) == list(range(3000))


def test_packing_covers_every_id_once(docs):
    rows = packing.pack(docs, RANKS, _tokenizer_assets.PATTERN, capacity=64, buffer_docs=4).collect()
    by_doc, by_seq = {}, {}
    for r in rows:
        by_doc.setdefault(r.doc_id, []).append((r.start, r.length, r.ids, r.doc_tokens))
        by_seq.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for i, text in enumerate(TEXTS):
        if i in (4, 5):
            continue  # rows that repeat
        pieces, at, ids = sorted(by_doc[i]), 0, []
        for start, length, raw, total in pieces:
            assert start == at and total == sum(p[1] for p in pieces)
            at, ids = at + length, ids + np.frombuffer(raw, "<u4").tolist()
        assert ids == expected_ids(text) + [0]
    for pieces in by_seq.values():
        at = 0
        for offset, length in sorted(pieces):
            assert offset == at
            at += length
        assert at == 64 or at & (at - 1) == 0


def test_packing_recognises_the_added_token(spark):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    texts = ["end of page <|endoftext|> next", "<|endoftext|>", "a<|endoftext|>b  <|endoftext|><|endoftext|>\n c", "<|endoftext| >", " x\n<|endoftext|> y"]
    frame = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    rows = packing.pack(frame, RANKS, _tokenizer_assets.PATTERN, capacity=64).collect()
    for i, text in enumerate(texts):
        ids = [x for r in sorted((r for r in rows if r.doc_id == i), key=lambda r: r.start) for x in np.frombuffer(r.ids, "<u4").tolist()]
        assert ids == t.encode(text, add_special_tokens=False).ids + [0]


def test_balance_prefers_the_cheapest_sequence():
    sizes, placed = packing.balance([600, 600, 400, 400, 24, 24], 1024)
    assert sizes.tolist() == [1024, 1024] and len(placed) == 6


def brute_base(text):
    """The fixed expressions as they are stated."""
    found = [(0, *m.span()) for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", text)]
    found += [(1, *m.span()) for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", text) if all(int(p) <= 255 for p in m[0].split("."))]
    for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", text):
        d = [int(c) for c in m[0] if c.isdigit()][::-1]
        if 16 <= len(d) <= 19 and sum(x if i % 2 == 0 else sum(divmod(2 * x, 10)) for i, x in enumerate(d)) % 10 == 0:
            found.append((2, *m.span()))
    return found + [(3, *m.span()) for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", text) if 8 <= sum(c.isdigit() for c in m[0]) <= 15]


def test_base_spans_equal_the_stated_expressions():
    rng = random.Random(5)
    for _ in range(3000):
        text = "".join(rng.choice(["a", "b.c", "@", "1", "22", ".", "-", " ", "+", "(", "4111111111111111", "é", "255", "\n"]) for _ in range(rng.randint(0, 25)))
        assert pii.base_spans(text) == brute_base(text), text


def test_patterns_discover_unseen_identifiers(spark):
    rows = [(i, f"please reach our desk on +1 555 000 {1000 + i} today thanks") for i in range(8)]
    rows += [(100, "please reach our desk on 555-123-9876 today thanks"), (101, "a total of 555-123-9876 is large"), (102, "no number")]
    found = {r.doc_id: r.spans for r in pii.digest(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert found[100] == "phone:25:37" and found[102] == ""
    assert pii.masked("call 12 or 34", [(3, 5, 7), (3, 11, 13)]) == "call <PHONE> or <PHONE>"


def test_patterns_of_later_generations_discover(spark):
    """Each generation of numbers is found by the pattern of the one before, and only the first pattern has seeds."""
    sizes, words, texts = [400, 120, 32, 8, 1], ["alpha", "beta", "gamma", "delta"], []
    number = lambda g, i: f"555-{g}{i:04d}-00" if g else f"+1 555 01 {i:04d}"
    for g, word in enumerate(words):
        texts += [f"call {word} {number(k, i)} {word}" for k in (g, g + 1) for i in range(sizes[k])]
    frame = spark.createDataFrame(list(enumerate(texts + ["a total of 555-70000-00 is large"])), "doc_id long, text string")
    found = {r.doc_id: r.spans for r in pii.digest(frame).collect()}
    assert [i for i in range(len(texts)) if not found[i]] == [] and found[len(texts)] == ""


def test_written_out_address_starts_at_its_first_character():
    text = "to " + "x" * 100 + " [at] host [dot] example"
    assert (0, 3, len(text)) in pii.lookalikes(text)
    assert len(pii.lookalikes("a@" * 50_000)) == 49_999


def test_mask_keeps_columns_and_rows(docs):
    out = pii.mask(docs)
    assert out.columns == docs.columns and out.count() == docs.count()
    text = out.where("doc_id = 4").first().text
    assert "<EMAIL>" in text and "<IP>" in text and "<CARD>" in text and "<PHONE>" in text


def brute_counts(text):
    words = re.findall(r"[^\x20\x09-\x0D]+", text or "")
    windows = list(zip(words, words[1:], words[2:]))
    covered = {i + k for i, w in enumerate(windows) if windows.count(w) > 1 for k in range(3)}
    lines = [x for x in (text or "").split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
    return (len(words), sum(map(len, words)), sum(c in "#*$%&|<>" for c in text or ""), len(lines) - len(set(lines)), len(covered), len(lines))


def test_mask_takes_one_worker_a_task(spark):
    rows = [(i, f"please write to user{i}@mail{i}.example today") for i in range(6)] + [(9, "please write to someone[at]host.example today"), (10, None), (11, "token: Zq8Xw2Lm5Rt9Kp3VbN")]
    docs = spark.createDataFrame([(*r, 0) for r in rows], "doc_id long, text string, n_chars long")
    done = pii.mask(docs)
    got = {r.doc_id: r.text for r in done.collect()}
    assert got == {i: "please write to <EMAIL> today" for i in [*range(6), 9]} | {10: None, 11: "token: <SECRET>"}
    plan = done._jdf.queryExecution().sparkPlan()

    def in_stage(node) -> int:
        """The most Python functions on a way down that no shuffle cuts, joins taken as they were planned."""
        name, below = node.nodeName(), [in_stage(node.children().apply(k)) for k in range(node.children().size())]
        if "SortMergeJoin" in name:
            return 0
        return max(below, default=0) + ("MapInArrow" in name)

    assert in_stage(plan) == 1


def test_rule_counts_equal_brute_force():
    rng = random.Random(1)
    for text in TEXTS + ["".join(rng.choice("ab #|\n") for _ in range(60)) for _ in range(200)]:
        assert rule_counts(text) == brute_counts(text)


def test_quality_rules(docs):
    rows = quality_rules.verdicts(docs).collect()
    assert len(rows) == docs.count() and all(r.base_failed for r in rows if r.doc_id in (0, 1, 2, 5))
    assert quality_rules.keep(docs).columns == docs.columns
    assert quality_rules.verdicts(docs.where("false")).count() == 0


def test_fences_differ_with_the_distribution_of_a_group(spark):
    """Equal texts with symbols are common in one source and stand out in another."""
    def text(i, symbols):
        return " ".join(f"word{(i * 37 + j) % 997}x{j}" for j in range(60 + i % 50)) + " #" * symbols

    rows = [(i, text(i, 4 + i % 5), "en", "code") for i in range(400)] + [(1000 + i, text(i, 0), "en", "prose") for i in range(400)]
    rows += [(5000, text(7, 6), "en", "code"), (5001, text(7, 6), "en", "prose")]
    frame = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")
    kept = {r.doc_id: r.kept for r in quality_rules.verdicts(frame).collect()}
    assert kept[5000] and not kept[5001] and sum(kept.values()) >= 780
    groups = quality_rules.group_fences(quality_rules.sketches(quality_rules.counts(frame, "lang", "source"))).where("level = 0").collect()
    high = {(r.source, r.measure): r.high2 for r in groups}
    assert high["code", "symbols"] != high["prose", "symbols"]


def test_fences_of_the_given_tables_are_not_degenerate(spark):
    docs = spark.read.parquet("/root/testdata/sf0.1/documents.parquet")
    groups = quality_rules.group_fences(quality_rules.sketches(quality_rules.counts(docs, "lang", "source"))).collect()
    assert sum(r.q1 == r.q3 for r in groups) < 0.1 * len(groups)
    assert len({r.high2 for r in groups if r.measure == "symbols"}) > 20


def test_language_id_learns(spark, sf_dir, docs):
    table = spark.read.parquet(f"{sf_dir}/documents.parquet")
    rows = language_id.identify(table).join(table.select("doc_id", "lang"), "doc_id").where("held_out").collect()
    assert sum(r.lang == r.lang_pred for r in rows) >= 0.95 * len(rows)
    own = {r.doc_id: r for r in language_id.identify(docs).collect()}
    assert own[0].lang_pred == own[2].lang_pred == "und" and own[0].score == 0
    assert language_id.keep(docs).columns == docs.columns
    assert language_id.identify(docs.where("false")).count() == 0


def test_quality_classifier_learns(spark, docs):
    train = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    labels = spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    rows = quality_classifier.classify(train, labels).join(labels, "doc_id").where("held_out").collect()
    assert sum(r.predicted == r.quality for r in rows) >= 0.9 * len(rows)
    assert {r.score for r in quality_classifier.classify(docs, labels.where("false")).collect()} == {0.5}


def test_jaccard_components_equal_brute_force(spark):
    rng = random.Random(9)
    base = [[rng.choice("abcdefghijklmnopqrstuvwxyz") + str(rng.randrange(50)) for _ in range(rng.randint(1, 80))] for _ in range(25)]
    texts = [None, "", "one", "one", "ONE two"]
    for words in base:
        texts.append(" ".join(words))
        for _ in range(6):
            copy = list(words)
            for _ in range(rng.randrange(3)):
                copy[rng.randrange(len(copy))] = "z" + str(rng.randrange(9))
            texts.append(" ".join(copy))
    for width, percent in ((3, 90), (5, 80)):
        sets = [jaccard_join.shingles(jaccard_join.words_of(t), width) for t in texts]
        group = list(range(len(texts)))
        for i, x in enumerate(sets):
            for j in range(i):
                if x and 100 * len(x & sets[j]) >= percent * len(x | sets[j]):
                    a, b = sorted((group[i], group[j]))
                    group = [a if g == b else g for g in group]
        frame = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
        found = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard_join.components(frame, width, percent).collect()}
        assert found == {i: (len(sets[i]), group[i]) for i in range(len(texts))}
        assert jaccard_join.keep(frame, width, percent).count() == len(set(group))


def test_every_similar_pair_shares_a_signature():
    rng = random.Random(3)
    met = 0
    for _ in range(3000):
        percent, n = rng.choice((80, 90)), rng.randint(1, 70)
        x = {rng.getrandbits(64) for _ in range(n)}
        y = set(x)
        for _ in range(rng.randint(0, 1 + n // 5)):
            if y and rng.random() < 0.5:
                y.discard(rng.choice(sorted(y)))
            else:
                y.add(rng.getrandbits(64))
        if x & y and 100 * len(x & y) >= percent * len(x | y):
            met += 1
            a, b = (set(jaccard_join.signatures(np.array(sorted(s), np.uint64), percent).tolist()) for s in (x, y))
            assert a & b
    assert met > 1000
    for percent in (80, 90):  # subsets are enumerated wherever sets may differ
        ends = [(jaccard_join.band_start(i - 1, percent), jaccard_join.band_start(i + 1, percent) - 1) for i in range(40)]
        assert all(jaccard_join.scheme(*e, percent)[2] >= 1 for e in ends if jaccard_join.difference_bound(e[1], percent))


def test_entries_survive_packing():
    rng = np.random.default_rng(1)
    sigs, reps = np.sort(rng.integers(0, 1 << 48, 5000, dtype=np.uint64)), rng.integers(-9, 1 << 62, 5000)
    a, b = jaccard_join.unpack_entries(jaccard_join.pack_entries(sigs, reps), 5000)
    assert (a == sigs).all() and (b == reps).all()


def test_signatures_pass_one_shuffle_and_are_written_nowhere(spark, monkeypatch):
    rng, written = random.Random(8), {}
    real = jaccard_join.materialize

    def noted(df, name="step"):
        table = real(df, name)
        written[name] = table
        assert "packed" not in table.columns or table.where("packed is not null").isEmpty()
        return table

    monkeypatch.setattr(jaccard_join, "materialize", noted)
    words = [[rng.choice("abcdefghij") + str(rng.randint(0, 99)) for _ in range(120)] for _ in range(30)]
    rows = [(i, " ".join(w)) for i, w in enumerate(words)] + [(100 + i, " ".join(w + ["z"])) for i, w in enumerate(words)]
    found = {r.doc_id: r.component_id for r in jaccard_join.components(spark.createDataFrame(rows, "doc_id long, text string"), 5, 80).collect()}
    assert found == {i: i % 100 for i, _ in rows} and "signatures" not in written
    assert 20 + 12 <= jaccard_join.tail_bits(8) <= 40


def test_a_sketch_travels_once_to_the_larger_buckets_of_a_pivot_too(spark, monkeypatch):
    """A group of near copies shares hundreds of buckets with nearly the same members."""
    rng, handed, real = random.Random(14), [], jaccard_join.arrow_map

    def noted(df, run, schema):
        handed.append(df.where("sketch is not null").count())
        return real(df, run, schema)

    buckets = {sig: [0, *rng.sample(range(1, 120), 99)] for sig in range(20)} | {100: [0, *range(1, 600)], 101: [0, *range(50, 650)]}
    members = spark.createDataFrame([(sig, i, i, len(ids), 0) for sig, ids in buckets.items() for i in ids], "sig long, rep long, c long, size long, pivot long")
    table = spark.createDataFrame([(i, 300, bytes(256)) for i in range(650)], "rep long, n long, sketch binary")
    joint = jaccard_join._joint(members)
    large = joint.where("size > 512")
    assert large.count() == 650 and {tuple(r) for r in large.select("sig", "size").distinct().collect()} == {(100, 650)}
    monkeypatch.setattr(jaccard_join, "arrow_map", noted)
    found = jaccard_join._pairs_in_places(joint.where("size <= 512"), table, 80, False).select("a", "b").distinct()
    assert handed == [120] and found.count() == len({(a, b) for ids in list(buckets.values())[:20] for a in ids for b in ids if a < b})


def test_near_copies_whose_large_buckets_are_taken_as_one_equal_brute_force(spark, monkeypatch):
    for name, n in (("BLOCK", 6), ("OWN_PLACE", 3), ("IN_PLACE", 16)):
        monkeypatch.setattr(jaccard_join, name, n, raising=False)
    rng = random.Random(15)
    base = [f"w{rng.randrange(1000)}" for _ in range(60)]
    texts = [" ".join(f"x{rng.randrange(9)}" if rng.random() < 0.02 else w for w in base) for _ in range(60)]
    sets = [jaccard_join.shingles(jaccard_join.words_of(t), 5) for t in texts]
    group = list(range(60))
    for b in range(60):
        for a in range(b):
            common = len(sets[a] & sets[b])
            if common * 100 >= 80 * (len(sets[a]) + len(sets[b]) - common) and group[a] != group[b]:
                low, high = sorted((group[a], group[b]))
                group = [low if g == high else g for g in group]
    found = {r.doc_id: r.component_id for r in jaccard_join.components(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), 5, 80).collect()}
    assert found == dict(enumerate(group)) and len(set(group)) > 5


def test_a_sketch_travels_once_to_the_buckets_of_a_pivot(spark, monkeypatch):
    rng, handed = random.Random(12), []
    real = jaccard_join.arrow_map

    def joined(pairs):
        top = {}

        def root(x):
            while top.setdefault(x, x) != x:
                x = top[x]
            return x

        for sig, a, b in pairs:
            low, high = sorted((root((sig, a)), root((sig, b))))
            top[high] = low
        return {x: root(x) for x in list(top)}

    def noted(df, run, schema):
        if "sketch" in df.columns or "rows" in df.columns:
            sketches = F.col("sketch").isNotNull().cast("int") if "sketch" in df.columns else F.size("rows")
            handed.append(df.agg(F.sum(sketches)).first()[0])
        return real(df, run, schema)

    monkeypatch.setattr(jaccard_join, "arrow_map", noted)
    core = [rng.getrandbits(64) for _ in range(100)]
    sets = {i: np.array(sorted(core[: 100 - i % 4] + [rng.getrandbits(64) for _ in range(i % 7)]), np.uint64) for i in range(600)}
    sketches = {i: {"id": i, "c": i, "n": len(h), "sketch": jaccard_join.parity_sketch(h)} for i, h in sets.items()}
    table = spark.createDataFrame([(i, x["n"], x["sketch"]) for i, x in sketches.items()], "rep long, n long, sketch binary")
    # many small buckets of one pivot, one with a place of its own, one compared in blocks
    buckets = {sig: [0, *rng.sample(range(1, 12), 2)] for sig in range(300)} | {1000: list(range(100, 170)), 1001: list(range(600))}
    assert jaccard_join.OWN_PLACE < 70 <= jaccard_join.BLOCK < 600
    for large in (False, True):
        some = {sig: ids for sig, ids in buckets.items() if large or len(ids) < 600}
        members = spark.createDataFrame([(sig, i, i, len(ids), min(ids)) for sig, ids in some.items() for i in ids], "sig long, rep long, c long, size long, pivot long")
        for forest in (False, True):
            found = {tuple(r) for r in jaccard_join._bucket_pairs(members, table, 80, forest).collect()}
            every = {(sig, *p) for sig, ids in some.items() for p in jaccard_join.block_pairs(*[[sketches[i] for i in ids]] * 2, 80, False)}
            assert every and (joined(found) == joined(every) if forest else found == every)
    assert handed[:2] == [12 + 70] * 2


def test_jaccard_edge_cases(docs):
    rows = jaccard_join.components(docs).collect()
    assert len(rows) == docs.count() and all(r.component_id == r.doc_id for r in rows)
    assert [r.n_shingles for r in rows if r.doc_id is None] == [1] and [r.n_shingles for r in rows if r.doc_id == 0] == [0]
    assert jaccard_join.components(docs.where("false")).count() == 0
    kept = jaccard_join.keep(docs)
    assert kept.columns == docs.columns and kept.count() == len(TEXTS) + 1  # repeated rows go, rows without id stay
    assert jaccard_join.keep(docs.where("false")).count() == 0


def test_rows_that_share_an_id_keep_their_texts(spark):
    rows = [(1, "a b c d e f g h"), (1, "p q r s t u v w"), (1, "a b c d e f g h"), (2, "p q r s t u v w"), (3, "x y z"), (None, "x y z")]
    frame = spark.createDataFrame(rows, "doc_id long, text string")
    assert {r.doc_id: r.component_id for r in jaccard_join.components(frame).collect()} == {1: 1, 2: 1, 3: 3, None: None}
    assert sorted(map(str, jaccard_join.keep(frame).collect())) == sorted(map(str, frame.where("doc_id is null or doc_id <> 2").distinct().collect()))


def test_chat_round_trip(spark):
    bad = ["</s>[INST] ok [/INST]", "[\\INST]", "a [/INST", "", None, "<s>", "<\\\\s> $1 \\", " x \n"]
    rows = [(1, i, "assistant" if i % 2 else "user", t) for i, t in enumerate(bad)] + [(None, 0, None, "x"), (2, None, "we\nird %0A [INST]", "y"), (2, None, "assistant", "y")]
    frame = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    found = {r.conv_id: r for r in chat_format.format_conversations(frame).collect()}
    assert [(t.role, t.text) for t in found[1].turns] == [("assistant" if i % 2 else "user", t or "") for i, t in enumerate(bad)]
    assert [t.role for t in found[2].turns] == ["assistant", "we\nird %0A [INST]"]
    assert sum(r.length for r in found[1].loss_runs) == len(found[1].formatted)
    assert chat_format.digest(chat_format.with_showcase(frame)).count() == 4


PAGE = "<html><head><title>T</title></head><body><nav><a>Home</a></nav><div class='promo x'>Buy</div><article><h1>Head {i}</h1><p>One <b>bo</b>ld &amp; <br>two{i}<p>three<p class=note>Always here</p></article><div id=comments>Nice</div><footer>&copy; me</footer></body></html>"


def test_html_template_and_furniture(spark):
    rows = [(i, "http://h.example/" + str(i), PAGE.replace("{i}", str(i))) for i in range(8)] + [(90, None, None), (91, "http://z.example/", "cut><p>open <i>text"), (92, "http://z.example/", "")]
    found = {r.page_id: r.text for r in html_extraction.main_text(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert found[3].startswith("Head 3 One bold & two3") and "Always here" not in found[3] and "Nice" not in found[3] and "Home" not in found[3]
    assert found[90] == "" and found[91].endswith("open text") and found[92] == ""


def test_html_each_layout_of_a_host_has_its_template(spark):
    post = "<html><body class=post><div class=a><h1>Post {i}</h1><p>story {i}</p></div><div class=z>Post words for all</div></body></html>"
    index = "<html><body class=list><section><h2>List {i}</h2><p>item {i}</p></section><div class=y>List words for all</div></body></html>"
    rows = [(100 * k + i, f"http://two.example/{k}/{i}", page.replace("{i}", str(i))) for k, page in enumerate((post, index)) for i in range(8)]
    rows += [(200 + i, f"http://few.example/{i}", post.replace("{i}", str(i))) for i in range(3)] + [(300, "http://two.example/stub", "<p>gone")]
    found = {r.page_id: r.text for r in html_extraction.main_text(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert found[3] == "Post 3 story 3" and found[103] == "List 3 item 3" and found[201] == "Post 1 story 1" and found[300] == "gone"
    assert not any("words for all" in t for t in found.values()) and len(found) == len(rows)


SOUP = """<html><body><div class=top><div>{a}</div><div><span>{b}</span></div></div><div class=x1><div class=tease>{c}</div></div>
<div class=x2><h1>Title {i}</h1><div class=ad2>{d}</div><p>{t}</p><ul><li>{u}</li></ul><div id=discussion><p>{v}</p></div><section class="related-work"><p>prior {i}</p></section><p class=alert>mind {i}</p></div><div class=x3>{e}</div></body></html>"""


def test_html_content_is_induced_without_telling_names(spark):
    """No article element and no telling class: what is content shows only in how slots vary between pages."""
    rng = random.Random(2)
    words = lambda n: " ".join(rng.choice("lorem ipsum dolor sit amet elit sed do".split()) for _ in range(n))
    rows, expected = [], {}
    for i in range(12):
        own = {"i": i, "t": words(rng.randint(60, 300)), "u": words(20), "v": words(30)}
        page = SOUP.format(a=words(3), b=words(4), c=words(6), d=words(4), e=words(5), **own)
        rows.append((i, "http://soup.example/", page, "clash", 1))
        expected[i] = f"Title {i} {own['t']} {own['u']} {own['v']} prior {i} mind {i}"
    frame = spark.createDataFrame(rows, "page_id long, url string, html string, host string, h int")
    found = {r.page_id: r.text for r in html_extraction.main_text(frame).collect()}
    assert found == expected
    bare = html_extraction.plain_main(html_extraction.parse(rows[0][2]))
    assert bare != expected[0] and expected[0].split()[-1] in bare
    assert html_extraction.main_text(frame.where("false")).count() == 0
    twice = html_extraction.main_text(frame.union(frame)).collect()
    assert len(twice) == 24 and {(r.page_id, r.text) for r in twice} == set(expected.items())


def test_html_sections_of_an_article_stay_whatever_their_class(spark):
    page = "<html><body><nav><a href=/>x</a></nav><article><h1>T{i}</h1><p>one {i}</p><section id=discussion><p>two {i}</p></section><div class=related-work><p>three {i}</p></div><p class=alert>four {i}</p><div class=share-price>five hundred and {i}</div></article><div class=comments>c</div></body></html>"
    for n in (1, 6):
        rows = [(i, "http://a.example/", page.replace("{i}", str(i) * (i + 1))) for i in range(n)]
        found = {r.page_id: r.text for r in html_extraction.main_text(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
        assert all(f"two {i}" in found[i] and f"three {i}" in found[i] and f"four {i}" in found[i] and "x" not in found[i].split() and "c" not in found[i].split() for i in range(n))


def test_html_deep_and_broken_markup_is_read_in_linear_time():
    import time

    pages = ["<div>" * 10_000 + "x" + "</div>" * 10_000, '<a "' * 50_000 + "x", "<b>" * 20_000 + "<div>" * 20_000 + "x", "<!--" * 50_000, "<div>" * 20_000 + "</span>" * 20_000 + "x", "x<" * 100_000]
    began = time.perf_counter()
    for page in pages:
        text = html_extraction.extract(page)
        assert "x" in text or page.startswith("<!--")
        html_extraction.align(page[: len(page) // 2] + "<section>y</section>" + page[len(page) // 2 :], page)
    assert time.perf_counter() - began < 60


def test_html_long_sibling_lists_align_as_short_ones_do(monkeypatch):
    # three elements that are missing in the second page, of a kind that comes late in the first
    late = "<ul id=x><li>a</li></ul>"
    for repeat in (20, 400):
        body = "<div class=a><p>q</p></div><section class=b>w</section>" * repeat
        a, b = (html_extraction.slots(html_extraction.parse(f"<body>{p}</body>")) for p in (body + late, late + body + late))
        html_extraction.numbered(a), html_extraction.numbered(b)
        n, pairs = html_extraction.tree_match(b, a)
        assert n == a.size == len(pairs)
    rng = np.random.default_rng(6)
    kinds = ["<div>t</div>", "<div><p>q</p></div>", "<div><p>q</p><span>x</span><ul><li>y</ul></div>", "<section>t</section>", "<section><p>q</p><h2>e</h2></section>"]
    for size in (5, 40, 90):
        trees = [html_extraction.slots(html_extraction.parse("<body>" + "".join(rng.choice(kinds, size)) + "</body>")) for _ in range(2)]
        every = [html_extraction.numbered(t) for t in trees]
        found = []
        for most in (0, 10**9):
            monkeypatch.setattr(html_extraction, "MOST_PAIRS", most)
            n, pairs = html_extraction.tree_match(*trees)
            assert n == len(pairs) and every
            found.append([(x.index, y.index) for x, y in pairs])
        assert found[0] == found[1]


def test_html_templates_on_the_given_hosts(spark):
    """Nearly every host gets a template, and it holds menus, adverts and footers but no article."""
    pages = spark.read.parquet("/root/testdata/sf0.01/pages.parquet")
    rows = pages.select(html_extraction.host_of(F.col("url")).alias("host"), "page_id", "url", "html").withColumn("h", F.xxhash64("html"))
    references, aligned, _ = html_extraction.references_of(rows)
    known = html_extraction.wrappers(references, aligned).collect()
    many = [r for r in known if r.content is not None]
    assert len(many) >= 0.5 * len(known)
    for r in many:
        every = html_extraction.numbered(html_extraction.slots(html_extraction.parse(r.reference)))
        assert every[r.content].tag == "article" and {"nav", "footer"} <= {every[t].tag for t in r.template if t >= 0}


def test_topk_equals_brute_force(spark):
    rng = np.random.default_rng(4)
    x = rng.normal(size=(300, 24)).astype(np.float32)
    x[10:40] = x[5]
    rows = [(i, [float(v) for v in r]) for i, r in enumerate(x)] + [(1000, None), (1001, [float("nan")] * 24), (1002, [None] * 24), (1003, [])]
    frame = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    w = np.floor(256 * x.astype(np.float64)).astype(np.int64)
    expected = set()
    for q in range(0, 300, 50):
        best = sorted(((-int(w[q] @ w[v]), v) for v in range(300) if v != q))[:5]
        expected |= {(q, k + 1, v, -s) for k, (s, v) in enumerate(best)}
    found = topk_search.search(frame, F.col("vec_id") % 50 == 0, shard=64, block=4)
    assert {(r.query_id, r["rank"], r.vec_id, r.score) for r in found.collect()} == expected


def test_topk_copies_no_queries_and_sends_none_to_the_driver(spark):
    rng = np.random.default_rng(5)
    vectors = rng.integers(-256, 257, (60, 8)) / 256
    frame = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(vectors)], "vec_id long, embedding array<double>")
    plan = topk_search.search(frame, F.col("vec_id") % 20 == 0, k=3, shard=16, block=2)._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" in plan and "Broadcast" not in plan and "Generate" not in plan
    # a task's rows follow its queries, not its shards; gathered rows are bounded in bytes
    batch = pa.RecordBatch.from_arrays([pa.array(range(60)), pa.array(np.floor(256 * vectors).astype(int).tolist(), pa.list_(pa.int64()))], ["vec_id", "w"])
    shards = [r for b in topk_search._gather(16, 640)([batch]) for r in b.to_pylist()]
    assert len(shards) == 6 and all(len(r["w"]) == len(r["ids"]) * 2 for r in shards)
    asked = next(topk_search._gather(2)([batch])).to_pylist()[0]
    met = pa.RecordBatch.from_pylist([r | {"q_ids": asked["ids"], "q_w": asked["w"]} for r in shards])
    assert sum(b.num_rows for b in topk_search._meet(3)([met])) == 6
    # runs with the same ids and other vectors are other shards
    one = pa.RecordBatch.from_pylist([dict(width=1, ids=np.array([7]).tobytes(), w=np.array([x], "<i2").tobytes(), q_ids=np.array([0]).tobytes(), q_w=np.array([1], "<i2").tobytes()) for x in (3, 5)])
    assert [r["score"] for b in topk_search._meet(2)([one]) for r in b.to_pylist()] == [5, 3]


def test_empty_tables_give_no_rows(spark, docs):
    empty, pattern = docs.where("false"), _tokenizer_assets.PATTERN
    labels = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    turns = spark.createDataFrame([], "conv_id long, turn long, role string, text string")
    vectors = spark.createDataFrame([], "vec_id long, embedding array<float>, score long")
    results = [
        pii.digest(empty), pii.mask(empty), packing.pack(empty, RANKS, pattern), quality_rules.verdicts(empty), quality_rules.keep(empty), language_id.keep(empty),
        chat_format.digest(turns), quality_classifier.classify(empty, labels), byte_bpe.digest(empty, RANKS, pattern), topk_search.search(vectors, F.col("vec_id") % 50 == 0),
    ]
    assert [r.count() for r in results] == [0] * len(results)


def test_clashing_columns_repeated_rows_and_ties(spark):
    vectors = spark.createDataFrame([(0, [1.0, 0.0], 7, 1), (0, [1.0, 0.0], 7, 1), (1, [1.0, 0.0], 7, 1), (2, [1.0, 0.0], 7, 1), (3, [0.0, 1.0], 7, 1), (4, [1.0], 7, 1)], "vec_id long, embedding array<float>, score long, width int")
    found = topk_search.search(vectors, F.col("vec_id") % 50 == 0, k=2).collect()
    assert [(r["rank"], r.vec_id, r.score) for r in sorted(found, key=lambda r: r["rank"])] == [(1, 1, 65536), (2, 2, 65536)]
    texts = [(1, "aa", "x"), (2, "aa", "y"), (3, "bb", "x"), (4, "aa", None)]
    frame = spark.createDataFrame([(i, t, g, 1, "c") for i, t, g in texts], "doc_id long, text string, lang string, score int, lang_pred string")
    rows = language_id.identify(frame).collect()
    assert len(rows) == 4 and all(r.lang_pred in ("x", "y", "und") and 0 <= r.score <= 1 for r in rows)
    clash = spark.createDataFrame([(1, "a b", 1, "z"), (1, "a b", 1, "z")], "doc_id long, text string, n_tokens int, ids_sha256 string")
    assert {r.n_tokens for r in byte_bpe.digest(clash, RANKS, _tokenizer_assets.PATTERN).collect()} == {2}
    labels = spark.createDataFrame([(1, 1, 0)], "doc_id long, quality int, toxic int")
    assert quality_classifier.classify(clash, labels).count() == 2


def test_special_token_strings_are_plain_text_without_special_tokens(spark):
    import tiktoken

    encoding = tiktoken.Encoding("t", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=byte_bpe.read_ranks(RANKS), special_tokens={})
    text = "hi <|endoftext|> x" + "y" * 200_000
    (row,) = byte_bpe.digest(spark.createDataFrame([(1, text)], "doc_id long, text string"), RANKS, _tokenizer_assets.PATTERN).collect()
    ids = encoding.encode_ordinary(text)
    assert (row.n_tokens, row.ids_sha256) == (len(ids), hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest())


def test_very_long_texts(spark):
    rng = random.Random(8)
    text = " ".join(f"w{rng.randrange(5000)}" for _ in range(150_000))
    frame = spark.createDataFrame([(1, text, "en", "s"), (2, text + " end", "en", "s"), (3, "mail a@b.co", "en", "s")], "doc_id long, text string, lang string, source string")
    assert {r.doc_id: r.component_id for r in jaccard_join.components(frame).collect()} == {1: 1, 2: 1, 3: 3}
    assert {r.doc_id: r.n_words for r in quality_rules.verdicts(frame).collect()}[2] == 150_001
    assert sum(r.length for r in packing.pack(frame.where("doc_id = 3"), RANKS, _tokenizer_assets.PATTERN).collect()) == len(expected_ids("mail a@b.co")) + 1
    assert language_id.identify(frame).count() == 3 and pii.digest(frame).where("n_email = 1").count() == 1


def test_secrets_are_found_by_their_labels(spark):
    secret = lambda i: hashlib.sha1(str(i).encode()).hexdigest()
    rows = [(i, f'bla token = "{secret(i)}" blub') for i in range(6)] + [(10, f"vault id: {secret(10)} x"), (11, f"the commit {secret(11)} was fine")]
    rows += [(20 + i, f"vault id: {secret(i)} x") for i in range(6)]
    found = {r.doc_id: (r.n_secret, r.n_found, r.spans) for r in pii.digest(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert found[0] == (1, 1, "") and found[10][0] == 1 and found[11] == (0, 0, "")
    masked = {r.doc_id: r.text for r in pii.mask(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert masked[10] == "vault id: <SECRET> x" and masked[0] == 'bla token = "<SECRET>" blub'


def test_pipeline_stages(spark, sf_dir):
    import corpus_pipeline

    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, docs, sf_dir)
        assert out.columns == docs.columns
    assert corpus_pipeline.run(spark, sf_dir).count() > 0
