"""Operators on documents against brute force, on rows that hold every odd case."""

import math
import random
import zlib
from collections import Counter

import brute
import numpy as np
from splitjoin import _tokenizer_assets
import pytest
from pyspark.sql import functions as F

from splitjoin.llm import jaccard, language_id, licenses, mixing, scoring, sentencepieces, substring, token_counts


def test_substring_dedup(odd, odd_rows, empty):
    out = substring.dedup(odd).select("doc_id", "n_words", "n_removed", F.sha2("kept", 256)).collect()
    want = brute.substring_dedup([(r[0], r[1]) for r in odd_rows])
    assert Counter(map(tuple, out)) == Counter(want)
    assert sum(r[2] for r in out) > 100_000
    assert substring.dedup(empty).count() == 0


def test_log_takes_batches_one_after_the_other(spark, odd):
    log = substring.FingerprintLog(spark, max_runs=2)
    first, second = odd.where("doc_id <= 8"), odd.where("doc_id > 8")
    for part in (first, second, second):
        log.ingest(substring.fingerprints(part))
    assert len(log.runs) <= 3
    prints = substring.fingerprints(second)
    cuts = substring.removals(log, prints, odd)
    got = substring.remove(second, cuts, "doc_id", ["doc_id"]).groupBy("doc_id").agg(F.max("n_removed").alias("n")).collect()
    whole = substring.dedup(odd).where("doc_id > 8").groupBy("doc_id").agg(F.max("n_removed").alias("n")).collect()
    assert {tuple(r) for r in got} == {tuple(r) for r in whole}


def test_log_is_opened_again_and_its_runs_are_not_shuffled(spark, tmp_path):
    rng = random.Random(12)
    texts = [" ".join(f"w{rng.randint(0, 5000)}" for _ in range(rng.randint(60, 200))) for _ in range(300)]
    rows = [(i, t) for i, t in enumerate([*texts, *texts[:200]])]
    docs = spark.createDataFrame(rows, "doc_id string, text string").repartition(3)
    first, second = (docs.where(f"int(doc_id) % 2 = {i}") for i in (0, 1))
    log = substring.FingerprintLog(spark, f"file://{tmp_path}/log")
    log.ingest(substring.fingerprints(first))
    other = spark.newSession()
    again = substring.FingerprintLog(other, f"file://{tmp_path}/log")
    assert again.runs == log.runs and again.buckets == log.buckets
    plan = again.fresh(substring.fingerprints(second))._jdf.queryExecution().executedPlan().toString()
    assert "SortMergeJoin" in plan and "Bucketed: true" in plan and plan.count("Exchange hashpartitioning") == 1
    again.ingest(substring.fingerprints(second))
    assert len(again.runs) == 2
    want = Counter((d, n) for d, _, n, _ in brute.substring_dedup([(str(i), t) for i, t in rows]))
    cuts = substring.removals(again, substring.fingerprints(docs), docs)
    got = substring.remove(docs, cuts, "doc_id", ["doc_id"]).select("doc_id", "n_removed").collect()
    assert Counter(map(tuple, got)) == want and sum(n for _, n in want) > 10_000
    again.compact()
    assert len(substring.FingerprintLog(spark, f"file://{tmp_path}/log").runs) == 1


@pytest.mark.parametrize(("size", "percent"), [(3, 90), (5, 80)])
def test_jaccard_join(odd, odd_rows, empty, size, percent):
    got = jaccard.jaccard_groups(odd, size, percent).collect()
    distinct = {r[0]: r[1] for r in odd_rows if r[0] is not None}
    want = {d: (n, c) for d, n, c in brute.jaccard(list(distinct.items()), size, percent)}
    for r in got:
        if r.doc is None:
            assert r.component_id is None and r.kept
        else:
            assert (r.n_shingles, r.component_id) == want[r.doc]
    assert len(got) == len(odd_rows)
    assert jaccard.jaccard_groups(empty, size, percent).count() == 0


def test_large_components_are_verified_in_chunks(spark, monkeypatch):
    monkeypatch.setattr(jaccard, "TILE_SETS", 4)
    monkeypatch.setattr(jaccard, "SHARED", 2)
    rng = random.Random(3)
    base = [f"w{i}" for i in range(120)]
    rows = []
    for i in range(70):  # a chain: each text differs from the one before in one word, so far ones do not link
        base[(7 * i) % 120] = f"x{i}"
        rows.append((i, " ".join(base)))
    rows += [(100 + i, " ".join([*base[:110], *(f"y{i}{j}" for j in range(10))])) for i in range(30)]
    rng.shuffle(rows)
    got = jaccard.jaccard_groups(spark.createDataFrame(rows, "doc_id long, text string"), 5, 80).collect()
    assert sorted((r.doc, r.n_shingles, r.component_id) for r in got) == sorted(brute.jaccard(rows, 5, 80))


def test_a_first_word_longer_than_a_part(spark):
    rows = [(1, "z" * 1_500_000 + " a b c d"), (2, "z" * 1_500_000 + " a"), (3, "z" * 1_500_000 + " a")]
    got = jaccard.jaccard_groups(spark.createDataFrame(rows, "doc_id long, text string"), 3, 90).collect()
    assert sorted((r.doc, r.n_shingles, r.component_id) for r in got) == [(1, 3, 1), (2, 1, 2), (3, 1, 2)]


def test_large_groups_are_tiled(spark, monkeypatch):
    monkeypatch.setattr(jaccard, "TILE_SETS", 8)
    base = [f"w{i}" for i in range(400)]
    rows = []
    for i in range(40):
        words = list(base)
        words[(i * 9) % 400] = f"edit{i}"
        rows.append((i, " ".join(words)))
    got = jaccard.jaccard_groups(spark.createDataFrame(rows, "doc_id long, text string"), 3, 90).collect()
    assert {(r.doc, r.n_shingles, r.component_id) for r in got} == set(brute.jaccard(rows, 3, 90))


def test_routing_keys_meet_for_every_pair_that_links():
    import numpy as np

    rng = np.random.default_rng(5)
    for percent in (80, 90):
        for n in (1, 2, 5, 9, 10, 19, 40, 111, 500):
            for _ in range(20):
                a = rng.integers(0, 2**63, n, dtype=np.uint64)
                gone = int(rng.integers(0, n * (100 - percent) // 100 + 1))
                new = rng.integers(0, 2**63, int(rng.integers(0, max(1, n * (100 - percent) // 200) + 1)), dtype=np.uint64)
                b = np.unique(np.concatenate([a[gone:], new]))
                a = np.unique(a)
                shared = len(np.intersect1d(a, b))
                if 100 * shared >= percent * (len(a) + len(b) - shared) and (len(a) != len(b) or (a != b).any()):
                    assert len(np.intersect1d(jaccard.part_keys(a, percent), jaccard.part_keys(b, percent))), (n, percent)


def test_folded_vectors_bound_what_sets_share():
    rng = np.random.default_rng(3)
    pool = rng.integers(0, 2**63, 9000, dtype=np.uint64)
    sets = [np.unique(rng.choice(pool, n, replace=False)) for n in (300, 700, 5000, 8000)]
    widths = [jaccard.groups_for(len(u)) for u in sets]
    assert widths == sorted(widths) and jaccard.groups_for(0) == jaccard.GROUPS and jaccard.groups_for(10**7) == jaccard.MOST_GROUPS
    points = jaccard.folded([jaccard.count_vector(u, w).astype(np.uint16).tobytes() for u, w in zip(sets, widths, strict=True)])
    assert points.shape == (4, min(widths)) and points.sum(1).tolist() == list(map(len, sets))
    for i, a in enumerate(sets):
        for j, b in enumerate(sets):
            assert len(np.intersect1d(a, b)) <= np.minimum(points[i], points[j]).sum()


def test_mix(odd, odd_rows, empty):
    got = mixing.mix(odd, (0.5, 1.5)).collect()
    by = {b: [r for r in got if r.budget == b] for b in (0, 1)}
    assert len(by[0]) == len(by[1]) == len(odd_rows)
    total = sum(len(brute.words(r[1])) for r in odd_rows)
    for b, share in ((0, 0.5), (1, 1.5)):
        assert sum(target for _, target in {(r.source_size, r.target) for r in by[b]}) == pytest.approx(share * total, rel=0.01)
        assert all(r.taken <= 2 * r.size and r.target <= 2 * r.source_size + 1e-6 for r in by[b])
    assert all(r.size == len(brute.words(dict((x[0], x[1]) for x in odd_rows)[r.doc_id])) for r in by[0] if r.doc_id)
    assert mixing.mix(empty).count() == 0
    again = {(r.doc_id, r.size, r.budget, r.taken) for r in mixing.mix(odd, (0.5, 1.5)).collect()}
    assert again == {(r.doc_id, r.size, r.budget, r.taken) for r in got}
    assert mixing.mixed_documents(odd).columns == odd.columns


def test_mix_of_repeated_rows(spark, tmp_path):
    import duckdb

    from splitjoin.llm import queries

    rows = [(7, "w " * 6, "en", "a", 0)] * 101 + [(None, "w " * 9, "en", "b", 0)] * 60 + [(i, "w " * i, "en", "b", 0) for i in range(10, 60)] + [(3, "", "en", None, 0)] * 3
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").repartition(4)
    got = mixing.mix(docs, (0.5, 0.8, 1.3)).collect()
    for budget in range(3):
        for size in {r.source_size for r in got}:
            own = [r for r in got if r.budget == budget and r.source_size == size]
            assert abs(sum(r.taken for r in own) - own[0].target) <= 0.5 * max(r.size for r in own)
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    have = Counter(tuple(r) for r in queries.op1_mix(spark, str(tmp_path)).collect())
    db = duckdb.connect()
    db.execute(f"CREATE VIEW documents AS SELECT * FROM '{tmp_path}/documents.parquet/*.parquet'")
    assert have == Counter(db.execute(queries.OP1_SQL).fetchall())
    assert mixing.mixed_documents(spark.read.parquet(f"{tmp_path}/documents.parquet")).count() > len(rows)


def test_smaller_budget_takes_a_subset(spark):
    rows = [(i, "w " * (1 + i % 5), None, f"s{i % 3}", 0) for i in range(300)]
    got = mixing.mix(spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long"), (0.3, 0.6, 0.9), stop=1.0).collect()
    took = [{r.doc_id for r in got if r.budget == b and r.copies} for b in range(3)]
    assert took[0] < took[1] < took[2]
    for b in range(3):
        for source in range(3):
            own = [r for r in got if r.budget == b and r.doc_id % 3 == source]
            assert abs(sum(r.taken for r in own) - own[0].target) <= 5


def test_token_counts_equal_the_library(odd, odd_rows, empty):
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("word_bpe_49k.json")
    lib = Tokenizer.from_file(path)
    texts = [r[1] or "" for r in odd_rows] + ["İstanbul ǅ ß ﬁ don't I'LL 'RE it's", "áb é    x\x00y\x1f \x85z", "١٢٣ 12ab ½", "ſ's ŉ", "a<|endoftext|>b e<|endoftext|>́", "Kİi̇ Σας ΑΣ"]
    counter = token_counts.ShortcutCounter(path)
    assert [counter.count(t.encode()) for t in texts] == [len(e.ids) for e in lib.encode_batch(texts, add_special_tokens=False)]
    got = token_counts.token_counts(odd, path).collect()
    assert Counter((r.doc_id, r.n_bytes, r.n_tokens, r.over_limit) for r in got) == Counter(
        (r[0], len((r[1] or "").encode()), len(e.ids), len(e.ids) > 2048) for r, e in zip(odd_rows, lib.encode_batch([r[1] or "" for r in odd_rows], add_special_tokens=False), strict=True)
    )
    assert counter.ascii_fits and token_counts.token_counts(empty, path).count() == 0


def test_a_tokenizer_file_of_another_kind(tmp_path):
    import json

    path = _tokenizer_assets.path("word_bpe_49k.json")
    for change in ({"lstrip": True}, {"normalized": True}):
        spec = json.load(open(path))
        spec["added_tokens"][0] |= change
        other = tmp_path / f"{next(iter(change))}.json"
        other.write_text(json.dumps(spec))
        with pytest.raises(ValueError):
            token_counts.ShortcutCounter(str(other))
    from tokenizers import Tokenizer

    spec = json.load(open(path))
    spec["pre_tokenizer"]["pretokenizers"][0]["pattern"]["Regex"] = r"[\p{L}\p{N}]+|[^\s\p{L}\p{N}]+"
    (tmp_path / "words.json").write_text(json.dumps(spec))
    counter, lib = token_counts.ShortcutCounter(str(tmp_path / "words.json")), Tokenizer.from_file(str(tmp_path / "words.json"))
    texts = ["it's a B2B deal 2024", "don't, we'll (see) x9y"]
    assert not counter.ascii_fits and [counter.count(t.encode()) for t in texts] == [len(e.ids) for e in lib.encode_batch(texts, add_special_tokens=False)]


def test_pieces_equal_the_library(odd, odd_rows, empty):
    import random

    import numpy as np
    import sentencepiece

    path = _tokenizer_assets.path("piece_bpe_32k.model")
    lib, codec = sentencepiece.SentencePieceProcessor(model_file=path), sentencepieces.Codec(path)
    rng = random.Random(1)
    texts = [r[1] or "" for r in odd_rows if len(r[1] or "") < 10**5] + ["".join(rng.choice("aaabcdethein  sng\n▁é日😀01.") for _ in range(rng.randint(0, 300))) for _ in range(300)] + ["ab" * 3000, " " * 700]
    for t in texts:
        ids = np.frombuffer(codec.encode(t), np.int32).tolist()
        assert ids == lib.encode(t, num_threads=1)
        assert not t or all(ids == list(codec.stream(w[i : i + n] for i in range(0, len(w), n))) for w in ["▁" + t.replace(" ", "▁")] for n in (7, 4096))
        assert codec.decode(ids) == t.replace("▁", " ")
    encoded = sentencepieces.encode_texts(odd, path, ["doc_id"])
    assert [r.text for r in sentencepieces.decode_ids(encoded, path, ["doc_id"]).collect()] == [r[1] or "" for r in odd_rows]
    report = sentencepieces.encoding_report(odd, path).collect()
    assert all(r.round_trip for r in report) and len(report) == len(odd_rows)
    assert sentencepieces.encoding_report(empty, path).count() == 0


def test_compatible_is_what_merging_gives():
    codec = sentencepieces.Codec(_tokenizer_assets.path("piece_bpe_32k.model"))
    import random

    rng, pieces = random.Random(2), [p for p in codec.parts if len(p) < 7]
    for _ in range(4000):
        a, b = rng.choice(pieces), rng.choice(pieces)
        assert codec._compatible(a, b) == (codec.merged(a + b) == [a, b])


def test_language_id(spark, odd, empty):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    held = F.crc32(F.col("doc_id").cast("string")) % 5 == 0
    net = language_id.train(docs, ~held)
    out = language_id.label_languages(docs, net, ["doc_id", "lang"]).where(held).collect()
    assert sum(r.lang == r.lang_pred for r in out) / len(out) >= 0.95
    odd_out = language_id.label_languages(odd, net, ["doc_id"]).collect()
    assert all((r.lang_pred == "und" and r.score == 0) == (r.doc_id in (4, 5, 6, 16) or (r.doc_id is None and r.score == 0)) for r in odd_out)
    assert language_id.train(empty, F.lit(True)) is None
    assert {r.lang_pred for r in language_id.label_languages(odd, None, ["doc_id"]).collect()} == {"und"}
    assert language_id.label_languages(empty, net, ["doc_id"]).count() == 0


def test_gradients_through_time():
    import numpy as np

    net = language_id.ByteGru(["a", "b", "c"], hidden=4)
    net.w = {k: v.astype("f8") for k, v in net.w.items()}
    rng = np.random.default_rng(0)
    seq, gold = rng.integers(0, 256, (4, 6)), rng.integers(0, 3, 6)
    _, g = net.gradients(seq, gold)
    for k, v in net.w.items():
        at = (int(seq[1, 2]), 1) if k[0] == "x" else tuple(0 for _ in v.shape)
        old, step = v[at], 1e-3
        v[at] = old + step
        up = net.gradients(seq, gold)[0]
        v[at] = old - step
        down = net.gradients(seq, gold)[0]
        v[at] = old
        assert (up - down) / (2 * step) == pytest.approx(g[k][at], rel=0.02, abs=1e-6)


def test_licenses(odd, odd_rows, empty):
    import re

    got = licenses.license_scan(odd).collect()
    word = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
    for r, row in zip(got, odd_rows, strict=True):
        w = word.findall("".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in row[1] or ""))
        places = [(i, label) for p, label in licenses.BASE_PHRASES.items() for i in range(len(w)) if w[i : i + len(p.split())] == p.split()]
        assert (r.n_words, r.n_base) == (len(w), len(places))
        assert r.base_labels == ",".join(sorted({x for _, x in places}))
        assert (r.first_word, r.last_word) == ((min(i for i, _ in places), max(i for i, _ in places)) if places else (None, None))
    tagged = next(r for r in got if r.doc_id == 18)
    assert tagged.labels == "apache-2,mit" and tagged.score == 1.0 and tagged.expressions == ["MIT Apache-2.0 or"]
    assert licenses.license_scan(empty).count() == 0


@pytest.mark.parametrize(
    ("text", "postfix"),
    [("MIT", "MIT"), ("MIT OR Apache-2.0 AND ISC", "MIT Apache-2.0 ISC and or"), ("(MIT OR ISC) AND GPL-2.0 WITH Classpath-exception-2.0 */", "MIT ISC or GPL-2.0 Classpath-exception-2.0 with and")],
)
def test_shunting_yard(text, postfix):
    assert " ".join(licenses.to_postfix(text)) == postfix


@pytest.mark.parametrize("text", ["", "AND MIT", "MIT OR", "(MIT", "(MIT ISC)"])
def test_broken_expressions(text):
    with pytest.raises(ValueError):
        licenses.to_postfix(text)


def test_every_tag_of_a_line_is_read():
    tag = "SPDX-License-Identifier:"
    got = licenses.scan(f"{tag} MIT some prose {tag} AND {tag} (GPL-2.0-only OR ISC) */ {tag} MPL-2.0\n{tag} Unlicense".encode())
    assert got[5:] == ("gpl-2,isc,mit,mpl-2,unlicense", 1.0, ["MIT", "GPL-2.0-only ISC or", "MPL-2.0", "Unlicense"], False)


def test_expressions_with_very_many_alternatives():
    text = " AND ".join(f"(A{i}-1.0 OR B{i}-1.0)" for i in range(40))
    labels = licenses.scan(f"SPDX-License-Identifier: {text}".encode())[5].split(",")
    assert sorted(labels) == sorted(f"{x}{i}-1.0" for i in range(40) for x in "ab")
    postfix = licenses.to_postfix("GPL-2.0-only WITH Classpath-exception-2.0 OR (MIT. AND ISC)")
    assert licenses.licences(postfix) == ["gpl-2 with classpath-exception-2.0", "mit", "isc"]
    assert licenses.satisfied(postfix) and not licenses.satisfied(postfix, frozenset({"mit"})) and licenses.satisfied(postfix, frozenset({"gpl-2"}))
    deep = licenses.to_postfix("(" * 5000 + "MIT" + ")" * 5000 + " OR ISC" * 5000)
    assert licenses.licences(deep) == ["mit", "isc"] and licenses.satisfied(deep)


def test_time_follows_the_length_of_a_text():
    import time

    text = b"under the MIT License. CC BY NC " * 100_000
    began = time.perf_counter()
    got = licenses.scan(text)
    assert got[1] == 200_000 and got[3] == 699_997 and time.perf_counter() - began < 5


def test_scores(spark, odd, odd_rows, empty):
    held = F.coalesce(F.crc32(F.col("doc_id").cast("string")) % 10 == 0, F.lit(False))
    got = scoring.score_texts(odd, held).collect()
    counts = Counter()
    for doc, text, *_ in odd_rows:
        if doc is None or zlib.crc32(str(doc).encode()) % 10:
            counts.update([*(text or "").encode().lower().split(), None])
    n, v = sum(counts.values()), len(counts)
    want = Counter()
    for doc, text, *_ in odd_rows:
        t = [*(text or "").encode().lower().split(), None]
        want[doc, len(t), sum(counts[x] > 0 for x in t), n, round(sum(math.log10((counts[x] + 0.1) / (n + 0.1 * (v + 1))) for x in t), 3)] += 1
    assert Counter((r.doc_id, r.n_tokens, r.n_known, r.train_tokens, round(r.base_score, 3)) for r in got) == want
    assert all(math.isfinite(r.score) and r.score < 0 for r in got)
    assert scoring.score_texts(empty, held).count() == 0


def _counted(seqs):
    single, pairs, triples = Counter(), Counter(), Counter()
    for s in seqs:
        single.update(s[1:])
        pairs.update(zip(s, s[1:], strict=False))
        triples.update(zip(s, s[1:], s[2:], strict=False))
    return single, pairs, triples, len(seqs)


def test_states_sum_to_one():
    tokens = [[2, 3, 4, 2, 3], [2, 3, 2, 3, 4], [4, 4, 2, 3], [5]]
    single, *rest = _counted([[scoring.BEGIN, *t, scoring.END] for t in tokens])
    m = scoring.build_automaton(single, *rest)
    assert len(m.fail) > 8
    for s in range(len(m.fail)):
        assert sum(10 ** m.step(s, w)[0] for w in [*single, -1]) == pytest.approx(1)


def test_scores_equal_the_automaton(spark, monkeypatch):
    import random

    monkeypatch.setattr(scoring, "BLOCK_BYTES", 3000)
    monkeypatch.setattr(scoring, "PART_GRAMS", 3000)
    rng = random.Random(8)
    fill = [" ".join(f"w{rng.randint(0, 300)}" for _ in range(60)) for _ in range(1000)]
    texts = [*fill, "rare pair here", "rare pair here", "rare pair there", "", None]
    rows = [(i, t, i % 9 == 4) for i, t in enumerate(texts)] + [(5000, "a rare pair here w1 w2 never", True)]
    got = {r.doc_id: r.score for r in scoring.score_texts(spark.createDataFrame(rows, "doc_id long, text string, held boolean").repartition(5), F.col("held")).collect()}
    names: dict = {}
    seqs = {i: [names.setdefault(w, scoring.FIRST_WORD + len(names)) for w in (t or "").split()] for i, t, _ in rows}
    m = scoring.build_automaton(*_counted([[scoring.BEGIN, *seqs[i], scoring.END] for i, _, h in rows if not h]))
    for i, s in seqs.items():
        assert got[i] == pytest.approx(m.score([*s, scoring.END]), abs=1e-6)
    assert len(got) == len(rows)


def test_a_text_that_occurs_twice_scores_higher(spark):
    import random

    rng = random.Random(5)
    texts = [" ".join(f"w{rng.randint(0, 500)}" for _ in range(80)) for _ in range(400)]
    rows = [(i, t) for i, t in enumerate([*texts, *texts[:40]])]
    got = {r.doc_id: r.score - r.base_score for r in scoring.score_texts(spark.createDataFrame(rows, "doc_id long, text string"), F.lit(False)).collect()}
    assert min(got[i] for i in range(40)) > max(got[i] for i in range(40, 400))
