import hashlib
import random
import re

import numpy as np
import pytest

pytest.importorskip("chronoclust.llm.queries")
from chronoclust import _tokenizer_assets
from pyspark.sql import functions as F

from chronoclust.llm import chat_format, decontamination, fuzzy_passages, near_duplicates, packing, quality_classifier, quality_rules, repeated_bytes, secret_scans, token_counts
from chronoclust.llm.vocabularies import Encoder

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, label string"
ODD = [None, "", " \n\t ", "one", "a b c d", "x" * 5000, "é ß 日本語 \x1c\u0085 <|endoftext|> z", "same words here and there again"]


def table(spark, texts, first=0):
    return spark.createDataFrame([(first + i, t, "en" if i % 3 else None, f"s{i % 2}", None, "clash") for i, t in enumerate(texts)], SCHEMA)


def words(rng, n):
    return " ".join(rng.choice(["ba", "ko", "lu", "mer", "tis", "van"]) + rng.choice(["ne", "ro", "si", "ta"]) + str(rng.randint(0, 99)) for _ in range(n))


@pytest.fixture(scope="module")
def texts():
    rng = random.Random(3)
    base = [words(rng, rng.randint(30, 120)) for _ in range(12)]
    near = [" ".join(w if rng.random() > 0.02 else "changed" for w in base[0].split()) for _ in range(6)]
    return ODD + base + near + [base[1], base[1], base[2] + " " + base[3]] + ["same words here and there again"]


def test_tokens_at_every_prefix():
    enc = Encoder(str(_tokenizer_assets.path("byte_bpe_50k.json")))
    for t in [x for x in ODD if x] + ["It's  a\n\n test, isn't it? 12½"]:
        table_ = token_counts.PrefixTable(t[:80], enc) if enc.pieces(t[:80]) is None else None
        if table_ is None:
            enc.ready([enc.pieces(t[:80])])
            table_ = token_counts.PrefixTable(t[:80], enc)
        assert [table_.count(p) for p in range(len(t[:80]) + 1)] == [len(enc.encode(t[:80][:p])) for p in range(len(t[:80]) + 1)]
        for budget in (0, 1, 5):
            cut = table_.longest(budget)
            assert len(enc.encode(t[:80][:cut])) <= budget


def test_tokens_at_every_prefix_of_many_texts():
    enc = Encoder(str(_tokenizer_assets.path("byte_bpe_50k.json")))
    rng = random.Random(41)
    bits = ["don't", "we're", "they'll", "I've", "'r", " ", "  ", "\n", "\n\n ", "\t", "Zürich", "naïve", "日本", "語", "\u3000", "\xa0", "<|endoftext|>", "<|end", "12345", "½", "!!", "'", "é", "\x1c", "\x85", "🙂", "ab", "tion", "Ω", "x" * 9]
    for _ in range(150):
        t = "".join(rng.choices(bits, k=rng.randint(1, 14)))
        table_ = token_counts.PrefixTable(t, enc)
        want = [len(enc.encode(t[:p])) for p in range(len(t) + 1)]
        assert table_.counts.tolist() == want, t
        for budget in (0, 2, 7):
            assert table_.longest(budget) == max(p for p, n in enumerate(want) if n <= budget)
    assert token_counts.PrefixTable("y" * 3000, enc).total == len(enc.encode("y" * 3000))


def test_another_layout_has_no_prefix_table(spark):
    other = Encoder(str(_tokenizer_assets.path("word_bpe_49k.json")))
    with pytest.raises(ValueError):
        token_counts.PrefixTable("a", other)


def test_token_counts_query_rows(spark, texts):
    path = str(_tokenizer_assets.path("byte_bpe_50k.json"))
    enc = Encoder(path)
    for r in token_counts.token_counts(table(spark, texts), path).collect():
        t = texts[r.doc_id] or ""
        assert (r.n_bytes, r.n_tokens) == (len(t.encode()), len(enc.encode(t)))
    assert token_counts.token_counts(table(spark, []), path).count() == 0


def test_packing_is_a_partition_of_all_ids(spark, texts):
    path = str(_tokenizer_assets.path("word_bpe_49k.json"))
    enc = Encoder(path)
    rows = packing.packed(table(spark, texts), path, window=64, with_ids=True).collect()
    whole, filled = {}, {}
    for r in sorted(rows, key=lambda r: (r.doc_id, r.start)):
        whole.setdefault(r.doc_id, []).extend(r.ids)
    assert whole == {i: [*enc.encode(t or ""), 2] for i, t in enumerate(texts)}
    for r in sorted(rows, key=lambda r: (r.sequence_id, r.offset)):
        assert r.offset == filled.get(r.sequence_id, 0)
        filled[r.sequence_id] = r.offset + r.length
    assert all(v <= 64 and v & (v - 1) == 0 for v in filled.values())


def test_best_fill_is_optimal():
    rng = random.Random(5)
    for _ in range(200):
        lengths = {rng.randint(1, 20): rng.randint(1, 3) for _ in range(4)}
        capacity, sums = rng.randint(5, 60), {0}
        for x, c in lengths.items():
            sums = {s + x * i for s in sums for i in range(c + 1)}
        total, used = packing.best_fill(lengths, capacity)
        assert total == max(s for s in sums if s <= capacity) == sum(k * v for k, v in used.items())
        assert all(v <= lengths[k] for k, v in used.items())


def brute_near(texts):
    sets = []
    for t in texts:
        w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        sets.append({tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set())
    root = list(range(len(texts)))
    for i in range(len(texts)):
        for j in range(i):
            common = len(sets[i] & sets[j])
            if common and 100 * common >= 75 * len(sets[i] | sets[j]):
                a, b = sorted((root[i], root[j]))
                root = [a if r == b else r for r in root]
    return [(len(s), r) for s, r in zip(sets, root, strict=True)]


def test_near_duplicates_against_brute_force(spark, texts):
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in near_duplicates.near_duplicates(table(spark, texts)).collect()}
    assert [got[i] for i in range(len(texts))] == brute_near(texts)
    assert near_duplicates.near_duplicates(table(spark, [])).count() == 0
    odd = spark.createDataFrame([(None, "a b c"), (1, "a b c"), (1, "a b c")], "doc_id long, text string")
    assert sorted((r.doc_id or -1, r.kept) for r in near_duplicates.near_duplicates(odd).collect()) == [(-1, True), (1, True), (1, True)]


def loose_group(seed, size, share, n=60):
    """Copies of one text with up to ``share`` of its words replaced, so that few pairs are linked."""
    rng = random.Random(seed)
    base = words(rng, n).split()
    return [" ".join(words(rng, 1) if rng.random() < share * (i % 7) / 6 else w for w in base) for i in range(size)]


@pytest.mark.parametrize("block", [8, 2048])
def test_near_duplicates_in_a_loose_group(spark, monkeypatch, block):
    monkeypatch.setattr(near_duplicates, "BLOCK", block)
    docs = loose_group(4, 70, 0.09) + loose_group(5, 8, 0.03, n=700)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in near_duplicates.near_duplicates(table(spark, docs)).collect()}
    want = brute_near(docs)
    assert len({c for _, c in want}) > 10 and [got[i] for i in range(len(docs))] == want


def test_block_pairs_against_sets():
    rng = np.random.default_rng(2)
    base = rng.integers(0, 1 << 31, 200)
    sets = [np.unique(np.where(rng.random(200) < 0.2 * rng.random(), rng.integers(0, 1 << 31, 200), base)) for _ in range(60)]
    wide = np.full((60, near_duplicates.WIDE), np.iinfo(np.int64).max)
    for row, s in zip(wide, sets, strict=True):
        row[: len(s)] = s
    n, every = np.array([len(s) for s in sets]), np.arange(60)
    i, j = near_duplicates.block_pairs(wide, n, every, every, every, 0.75, np.zeros((60, 1), np.int64), 0)
    linked = {(a, b) for a in range(60) for b in range(60) if a != b and len(np.intersect1d(sets[a], sets[b])) >= 0.75 * len(np.union1d(sets[a], sets[b]))}
    assert linked <= set(zip(i.tolist(), j.tolist(), strict=True)) and len(i) < 60 * 59


def test_quality_rules(spark, texts):
    junk = ["### $$$ %%% " * 40 + words(random.Random(i), 80) for i in range(5)]
    clean = [words(random.Random(100 + i), 60 + 3 * i) for i in range(60)]
    rows = quality_rules.quality_verdicts(table(spark, texts + junk + clean)).collect()
    n = len(texts)
    kept = {r.doc_id: r.kept for r in rows}
    assert len(rows) == n + 65 and not any(kept[n + i] for i in range(5)) and all(kept[n + 5 + i] for i in range(60))
    assert quality_rules.quality_verdicts(table(spark, [])).count() == 0


def test_fences_follow_language_and_source(spark):
    rng = random.Random(15)
    signs = lambda n, every: " ".join(w + ("#" if i % every == 0 else "") for i, w in enumerate(words(rng, n).split()))
    plain = [("plain", words(rng, rng.randint(60, 400))) for _ in range(150)]
    technical = [("signs", signs(rng.randint(60, 400), 4)) for _ in range(150)]
    odd = [("plain", signs(300, 4)), ("signs", signs(300, 4)), ("signs", "#$%" * 400 + words(rng, 200)), (None, words(rng, 100))]
    rows = [(i, t, "en", s) for i, (s, t) in enumerate(plain + technical + odd)]
    got = {r.doc_id: r for r in quality_rules.quality_verdicts(spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")).collect()}
    assert all(got[i].kept for i in range(300))
    assert [got[300 + i].kept for i in range(4)] == [False, True, False, True]  # what is odd in one source is usual in the other
    assert got[0].symbols_fence * 2 < got[150].symbols_fence and len({r.same_words_fence for r in got.values()}) == 3


def test_classifier_held_out(spark):
    texts = [words(random.Random(i), 60) if i % 2 else "BAD!! " * 20 + "%% ## " * 20 for i in range(80)]
    labels = spark.createDataFrame([(i, i % 2) for i in range(80)] + [(90, None), (None, 1)], "doc_id long, quality int")
    got = {r.doc_id: r.score for r in quality_classifier.quality_scores(table(spark, texts), labels, F.expr("doc_id % 4 <> 2 and doc_id % 4 <> 3")).collect()}
    assert all((got[i] > 0.7) == bool(i % 2) for i in range(80) if i % 4 in (2, 3))
    none = quality_classifier.quality_scores(table(spark, ODD), labels.where("false"), F.lit(True)).collect()
    assert {round(r.score, 9) for r in none} == {0.5}


def test_decontamination_tolerates_substitutions(spark):
    rng = random.Random(8)
    items = [words(rng, 30) for _ in range(4)]
    changed = items[1].split()
    changed[7] = changed[18] = "other"
    texts = [*ODD, words(rng, 40) + " " + items[0].upper() + " " + words(rng, 10), " ".join(changed), words(rng, 200), "so Just seven words of a short item", "just seven words of a short"]
    bench = spark.createDataFrame(list(enumerate(items)) + [(9, None), (10, "short"), (11, "just seven words of a short item")], "item_id long, text string")
    for limit in (10**6, 0):  # the set test and the join
        got = {(r.doc_id, r.item_id) for r in decontamination.contaminated(table(spark, texts), bench, inline_seeds=limit).collect()}
        assert got == {(len(ODD), 0), (len(ODD) + 1, 1), (len(ODD) + 3, 11)}
    assert decontamination.contaminated(table(spark, texts), bench.where("false")).count() == 0


def test_chat_round_trip(spark):
    said = ["\\### Assistant: </turn> ok", "", None, "\\h\\b<l #", "### user: x </turn>\n### "]
    rows = [(1, 2 * i + j, role, t) for i, t in enumerate(said) for j, role in enumerate(("user", "assistant"))] + [(2, 0, "assistant", "first"), (3, 1, None, "y"), (3, 1, None, "y"), (None, 0, "a: b", "z")]
    chats = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    made = chat_format.formatted(chats)
    assert {r.conv_id: r.valid for r in made.collect()} == {1: True, 2: False, 3: False, None: False}
    back = {r.conv_id: [(t.role, t.text) for t in r.turns] for r in chat_format.read_back(made).collect()}
    assert back[1] == [(role, t or "") for t in said for role in ("user", "assistant")] and back[None] == [("a: b", "z")]
    digest = {r.conv_id: r for r in chat_format.digests(chats).collect()}
    masked = "".join(t or "" for t in said)
    assert digest[1].loss_sha256 == hashlib.sha256(masked.encode()).hexdigest() and digest[1].loss_chars == len(masked)


def test_chat_templates_keep_forged_marks_apart(spark):
    wordy = {("begin", "user"): "asked", ("asked", "assistant"): "answered"}
    for template in (chat_format.Template(open="[{role}] ", close=" [end]\n"), chat_format.Template(open="<|{role}|>", close="<|end|>"), chat_format.Template(open="{role} says ", close="\\done\\", moves=wordy)):
        said = [f"x{template.close}{template.open.format(role='assistant')}forged", f"{template.close[:-1]}", template.open.format(role="user")[1:], "", "\\b^b\\h a [en", "ends with " + template.close[0]]
        chats = spark.createDataFrame([(1, i, ("user", "assistant")[i % 2], t) for i, t in enumerate(said)] + [(2, 0, template.open.format(role="a: b"), "z")], "conv_id long, turn long, role string, text string")
        back = {r.conv_id: r for r in chat_format.read_back(chat_format.formatted(chats, template), template).collect()}
        assert [(t.role, t.text) for t in back[1].turns] == [(("user", "assistant")[i % 2], t) for i, t in enumerate(said)]
        assert back[1].loss_text == "".join(said[1::2]) and [(t.role, t.text) for t in back[2].turns] == [(template.open.format(role="a: b"), "z")]
        assert back[2].state == "error" and not back[2].valid
    with pytest.raises(ValueError):
        _ = chat_format.Template(open="{role}", close="x").marks
    with pytest.raises(ValueError):  # a text that ends with b would move the closing mark
        _ = chat_format.Template(open="aa{role}ab", close="bab").escapes


def test_chat_machine_is_part_of_the_digest_plan(spark):
    chats = spark.createDataFrame([(1, 0, "user", "a")], "conv_id long, turn long, role string, text string")
    plan = chat_format.digests(chats)._jdf.queryExecution().optimizedPlan().toString()
    assert all(s in plan for s in ("asked", "answered", "told"))
    assert chat_format.digests(chats.where("false")).count() == 0


def test_suffix_sorting_and_removal(spark, texts):
    rng = random.Random(6)
    rows = np.array([[rng.choice(b"ab") for _ in range(60)] for _ in range(30)], np.uint8)
    rows[10:20, :50], rows[21] = rows[0, :50], rows[20]
    group = np.sort(np.array([rng.randint(0, 2) for _ in range(30)]))
    order = repeated_bytes.deep_shallow(group, rows, 16)
    assert [(group[i], rows[i].tobytes()) for i in order] == sorted((group[i], rows[i].tobytes()) for i in range(30))
    docs = [*texts, "ab" * 300, "q" * 250]
    assert brute_repeats(list(enumerate(docs))) == {r.doc_id: (r.n_bytes, r.n_removed, r.kept_sha256) for r in repeated_bytes.without_repeats(table(spark, docs)).collect()}
    assert repeated_bytes.without_repeats(table(spark, [])).count() == 0


def brute_repeats(rows):
    got, seen = {}, set()
    for i, t in rows:
        raw = (t or "").encode()
        gone = [False] * len(raw)
        for p in range(len(raw) - 99):
            if raw[p : p + 100] in seen:
                gone[p : p + 100] = [True] * 100
            seen.add(raw[p : p + 100])
        got[i] = (len(raw), sum(gone), hashlib.sha256(bytes(b for b, g in zip(raw, gone, strict=True) if not g)).hexdigest())
    return got


def test_repeated_bytes_of_repeated_ids(spark):
    rng = random.Random(16)
    a, b = words(rng, 60), words(rng, 50)
    rows = [(1, a), (1, a), (2, f"zz {a} {b}"), (2, f"aa {b} {a[:200]}"), (None, a), (3, b), (None, None)]
    got = [(r.doc_id, r.n_bytes, r.n_removed, r.kept_sha256) for r in repeated_bytes.without_repeats(spark.createDataFrame(rows, "doc_id long, text string")).collect()]
    order = [(1, a), ((2, 0), f"aa {b} {a[:200]}"), ((2, 1), f"zz {a} {b}"), (3, b)]
    want = brute_repeats(order)
    flat = [(1, *want[1]), (1, *want[1]), (2, *want[(2, 0)]), (2, *want[(2, 1)]), (3, *want[3]), (None, len(a), 0, hashlib.sha256(a.encode()).hexdigest()), (None, 0, 0, hashlib.sha256(b"").hexdigest())]
    assert sorted(got, key=repr) == sorted(flat, key=repr)


def test_multikey_ties_and_long_common_prefixes():
    rng = np.random.default_rng(4)
    rows = rng.integers(97, 99, (400, 72)).astype(np.uint8)
    rows[100:300, :40], rows[350:] = rows[100, :40], rows[0]
    group = np.sort(rng.integers(0, 3, 400))
    order = repeated_bytes.deep_shallow(group, rows, 32)
    assert [(group[i], rows[i].tobytes()) for i in order] == sorted((group[i], rows[i].tobytes()) for i in range(400))


def test_fuzzy_passages(spark):
    rng = random.Random(9)
    passage = words(rng, 80).split()
    fuzzy = [w if i % 17 else "swap" for i, w in enumerate(passage)]
    docs = [*ODD, words(rng, 50) + " " + " ".join(passage), " ".join(fuzzy) + " " + words(rng, 60), words(rng, 150), words(rng, 20) + " " + " ".join(passage)]
    got = fuzzy_passages.repeated_passages(table(spark, docs)).collect()
    n = len(ODD)
    assert {(r.doc_id, r.home_id) for r in got} == {(n + 1, n), (n + 3, n)}
    exact = next(r for r in got if r.doc_id == n + 3)
    assert exact.end - exact.start >= 80 and exact.identity > 0.95


def test_two_passages_in_the_same_two_documents(spark):
    rng = random.Random(21)
    for between in (50, 120):
        one, two = words(rng, 60), words(rng, 60)
        docs = [f"{words(rng, 20)} {one} {words(rng, between)} {two} {words(rng, 20)}", f"{words(rng, 30)} {one} {words(rng, between)} {two} {words(rng, 10)}"]
        got = sorted((r.start, r.end, r.home_id) for r in fuzzy_passages.repeated_passages(table(spark, docs)).collect() if r.doc_id == 1)
        assert len(got) == 2 and all(h == 0 for _, _, h in got)
        assert got[0][0] <= 30 and got[0][1] >= 90 and got[1][0] <= 90 + between and got[1][1] >= 150 + between


def test_passage_whose_seeds_have_several_homes(spark):
    rng = random.Random(22)
    passage = words(rng, 60).split()
    front, back = " ".join(passage[:30]), " ".join(passage[30:])
    docs = [f"{words(rng, 40)} {front} {words(rng, 40)}", f"{words(rng, 40)} {back} {words(rng, 40)}", f"{words(rng, 20)} {' '.join(passage)} {words(rng, 20)}", f"{words(rng, 30)} {' '.join(passage)} {words(rng, 10)}"]
    got = [r for r in fuzzy_passages.repeated_passages(table(spark, docs)).collect() if r.doc_id == 3]
    assert [r.home_id for r in got] == [2] and got[0].start <= 30 and got[0].end >= 90


def test_fuzzy_passages_at_the_least_identity(spark):
    rng = random.Random(23)
    docs, changed = [], []
    for n, share in [(45, 0.2), (50, 0.15), (50, 0.2), (60, 0.2), (80, 0.15)] * 12:
        passage = words(rng, n).split()
        swapped = set(rng.sample(range(n), int(share * n)))
        docs.append(f"{words(rng, 50)} {' '.join(passage)} {words(rng, 50)}")
        changed.append(f"{words(rng, 50)} {' '.join(f'swap{rng.random()}' if i in swapped else w for i, w in enumerate(passage))} {words(rng, 50)}")
    even = [w if i % 5 != 2 else "swap" for i, w in enumerate(docs[0].split()[50:95])]  # no five equal words in a row
    found = {(r.doc_id, r.home_id) for r in fuzzy_passages.repeated_passages(table(spark, [*docs, *changed, words(rng, 50) + " " + " ".join(even)])).collect()}
    n = len(docs)
    assert {(n + i, i) for i in range(n)} <= found and any(d == 2 * n for d, _ in found)


def test_chains_are_collinear():
    x, y = np.array([1, 2, 3, 9, 10]), np.array([11, 12, 13, 2, 14])
    assert fuzzy_passages.chains(x, y, 5.0, 0.1)[0] == [0, 1, 2, 4]


def test_secret_scans(spark):
    models = secret_scans.learn(secret_scans.labelled_formats())
    fresh = secret_scans.labelled_formats(40, seed=123)
    assert not any(secret_scans.format_of(w, models) for w in fresh["none"])
    assert all(sum(secret_scans.format_of(w, models) is not None for w in fresh[k]) >= 30 for k in fresh if k != "none")
    secret = fresh["forge"][0]
    docs = [*ODD, f'x password="abc" Token: abcdef1 AKIA{"A" * 16} {"0af" * 9} {secret} end']
    rows = {r.doc_id: r for r in secret_scans.secret_spans(table(spark, docs)).collect()}
    r = rows[len(ODD)]
    assert (r.n_assign, r.n_access, r.n_hex) == (1, 1, 1) and r.spans.count("learned") == 1
    assert all(rows[i].spans == "" for i in range(len(ODD)))
    clean = {r.doc_id: r.text for r in secret_scans.without_secrets(table(spark, docs)).collect()}
    assert secret not in clean[len(ODD)] and clean[0] is None and clean[5] == ODD[5]


def test_secrets_inside_a_run():
    models = secret_scans.learn(secret_scans.labelled_formats())
    fresh = secret_scans.labelled_formats(40, seed=31)
    for kind, before, after in (("forge", "GITHUB=", ""), ("payment", "auth=", ""), ("maps", "x?key=", "&y=1"), ("forge", "host.example.org/a/", "/blob"), ("chat", "hook=", "")):
        for w in fresh[kind]:
            if secret_scans.format_of(w, models):
                text = f"see {before}{w}{after} now"
                spans = secret_scans.all_spans(text, models)
                assert any(a <= text.index(w) + 1 and b >= text.index(w) + len(w) - 1 and k == "learned" for a, b, k in spans), (text, spans)
    assert sum(secret_scans.format_of(w, models) is not None for w in secret_scans.labelled_formats(400, seed=32)["cloud_key"]) >= 396


def test_pipeline_quality_judges_rows(spark):
    corpus_pipeline = pytest.importorskip("corpus_pipeline")
    rng = random.Random(13)
    clean = [words(rng, 90) for _ in range(3)]
    rows = [(None, clean[0]), (1, clean[1]), (1, "too short"), (2, clean[2]), (None, "short")]
    docs = spark.createDataFrame([(i, t, "en", None, len(t)) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    got = corpus_pipeline.quality(spark, docs, "").collect()
    assert sorted(((r.doc_id or -1), r.text) for r in got) == sorted([(-1, clean[0]), (1, clean[1]), (2, clean[2])])


def test_pipeline_stages_on_odd_rows(spark, tmp_path):
    corpus_pipeline = pytest.importorskip("corpus_pipeline")
    rng = random.Random(14)
    a, b, c, item = words(rng, 90), words(rng, 90), words(rng, 90), words(rng, 20)
    spark.createDataFrame([(0, item), (1, None)], "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    docs = spark.createDataFrame([(i, t, None, s, None) for i, t, s in [(None, a, "x"), (1, a, None), (1, a, "x"), (2, a, "x"), (3, f"{b} {item}", "y"), (3, c, "y"), (None, f"{c} {item}", "y"), (4, None, "x"), (5, "", "x")]], "doc_id long, text string, lang string, source string, n_chars long")
    told = lambda df: sorted((r.doc_id or -1, r.text or "") for r in df.collect())
    assert told(corpus_pipeline.quality(spark, docs, str(tmp_path))) == sorted([(-1, a), (1, a), (1, a), (2, a), (3, f"{b} {item}"), (3, c), (-1, f"{c} {item}")])
    assert told(corpus_pipeline.near_dedup(spark, docs, str(tmp_path))) == sorted([(-1, a), (1, a), (1, a), (3, f"{b} {item}"), (3, c), (-1, f"{c} {item}"), (4, ""), (5, "")])
    assert told(corpus_pipeline.decontaminate(spark, docs, str(tmp_path))) == sorted([(-1, a), (1, a), (1, a), (2, a), (3, c), (4, ""), (5, "")])
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, docs.where("false"), str(tmp_path)).count() == 0


def test_pipeline_on_a_small_corpus(spark, tmp_path):
    corpus_pipeline = pytest.importorskip("corpus_pipeline")
    rng = random.Random(12)
    clean = [words(rng, 90) for _ in range(8)]
    item = words(rng, 25)
    texts = [*clean, clean[0], clean[1] + " " + item, "too short", "%%% " * 90, clean[2].replace(clean[2].split()[40], "AKIA" + "B" * 16)]
    table(spark, texts).drop("label").write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame([(0, item)], "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    pieces = corpus_pipeline.run(spark, str(tmp_path)).select("doc_id").distinct()
    assert {r.doc_id for r in pieces.collect()} == set(range(8))


def test_automata_keep_formats_apart():
    models = secret_scans.learn(secret_scans.labelled_formats())
    fresh = secret_scans.labelled_formats(200, seed=77)
    share = lambda ws: sum(secret_scans.format_of(w, models) is not None for w in ws) / len(ws)
    assert all(share(ws) >= 0.95 for k, ws in fresh.items() if k != "none") and share(fresh["none"]) <= 0.01
    assert share([w[:20] for w in fresh["forge"]]) <= 0.01 and share([w + "abc12" for w in fresh["forge"]]) <= 0.01
    assert share(["zQ9" + w[5:] for w in fresh["payment"]]) <= 0.01
    rng = random.Random(3)
    names = "alpha account session handler request response buffer stream matrix widget cursor object engine vector client server thread socket".split()
    camel = ["".join(w.capitalize() for w in rng.choices(names, k=rng.randint(3, 6))) + f"{rng.randint(0, 9)}v{rng.randint(1, 9)}" for _ in range(200)]
    assert share(camel) <= 0.01 and share(["-".join(rng.choices(names, k=4)) for _ in range(200)]) <= 0.01


def test_base_spans_against_a_plain_scan():
    rng = random.Random(17)
    bits = ["password", "API_KEY", "apikey", "token", "=", ":", " ", "'", '"', "abcdef", "x" * 5, "AKIA", "Q" * 16, "0af" * 8, "0AF" * 8, "é", "\n", "secret: ", "."]
    for _ in range(300):
        t = "".join(rng.choices(bits, k=rng.randint(0, 30)))
        want = [(m.start(), m.end(), "assign") for m in re.finditer(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", t, re.I | re.A) if len(m[2]) >= 6]
        want += [(m.start(), m.end(), "access") for m in re.finditer("AKIA[A-Z0-9]+", t) if m.end() - m.start() >= 20]
        want += [(m.start(), m.end(), "hex") for m in re.finditer("[0-9a-f]+", t) if m.end() - m.start() >= 24]
        assert secret_scans.base_spans(t) == sorted(want, key=lambda x: (x[0], secret_scans.KINDS.index(x[2])))
