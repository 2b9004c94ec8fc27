"""Training-data operators: brute force, round trips, held-out accuracy, edge cases."""

import hashlib
import itertools
import random
import re
import types

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from private_series.llm import chat, golay, licences, lines, mixing, mpeg, pieces, quality, queries, rollups, simhash, sql, topk
from private_series.llm.components import connected_components

SF = "/root/testdata/sf0.001"
DOC = "doc_id long, text string, lang string, source string, n_chars long, size string"
MODEL = queries.PIECES


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls in any column, empty, blank and long texts, repeated rows, an extra column with a clashing name."""
    base = "alpha beta gamma delta epsilon zeta eta theta"
    rows = [(1, base, "en", "a", 5, "x"), (2, base, "en", "a", 5, "x"), (3, None, None, None, None, None), (4, "", "en", "b", 0, "x"), (None, base + " iota", "en", None, 1, "x"), (5, " \n\t ", "de", "b", 4, "x"), (1, base, "en", "a", 5, "x"), (6, "wort " * 30000, "de", "c", 150000, "x"), (7, f"{base}\n{base} iota\nshort line", "fr", "c", 99, "x"), (8, "x▁y ä \U0001f600 \x00z", "fr", "c", 9, "x")]
    return spark.createDataFrame(rows, DOC).cache()


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], DOC)


@pytest.mark.parametrize("name", sorted(sql.oracle_sql()))
def test_sql_twins(name, same):
    same(queries.queries()[name], sql.oracle_sql()[name])


def test_mixing(spark, odd, none):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    a, b = (mixing.plan_copies(docs).select("doc_id", "source", "size", "source_size", "target", "copies").toPandas() for _ in range(2))
    assert a.sort_values("doc_id").reset_index(drop=True).equals(b.sort_values("doc_id").reset_index(drop=True))
    each = a.drop_duplicates("source")
    assert each.target.sum() == pytest.approx(1.5 * a["size"].sum()) and (each.target <= 2 * each.source_size + 1e-6).all()
    taken = (a["size"] * a.copies).groupby(a.source).sum()
    assert a.copies.max() <= 2
    for _, r in each.iterrows():
        assert abs(taken[r.source] - r.target) <= 2.5 * a[a.source == r.source]["size"].max()
    got = mixing.plan_copies(odd)
    assert got.count() == 10 and {"size", "lang"} <= set(got.columns)
    assert mixing.mix_sources(none).count() == 0 and mixing.mix_sources(odd).columns == odd.columns


def test_quality_held_out(spark, odd, none):
    big = "/root/testdata/sf0.01"
    scored = queries.op2_quality_fm(spark, big).join(spark.read.parquet(f"{big}/labels.parquet"), "doc_id").where("held_out").toPandas()
    assert (scored.predicted == scored.quality).mean() > 0.93
    got = quality.score_quality(odd, quality.learn([])).toPandas()
    assert (got.score == 0.5).all() and quality.score_quality(none, quality.learn([])).count() == 0


def test_machine_is_the_pairwise_sum():
    rng = np.random.default_rng(0)
    dims = (1 << quality.BITS) + quality.N_STRUCT
    m = quality.FactorisationMachine(0.3, rng.normal(size=dims), rng.normal(size=(dims, 3)), np.zeros(quality.N_STRUCT), np.ones(quality.N_STRUCT))
    at, x = np.array([3, 77, 5000, 32768]), rng.normal(size=4)
    slow = 0.3 + m.w[at] @ x + sum((m.v[at[i]] @ m.v[at[j]]) * x[i] * x[j] for i, j in itertools.combinations(range(4), 2))
    assert m.raw(at, x) == pytest.approx(slow)


def test_scores_are_the_pairwise_sum_over_texts(spark, odd):
    """Scores of whole texts against a pass over all pairs of features, words counted one by one."""
    import math
    import zlib

    rng = np.random.default_rng(3)
    dims = (1 << quality.BITS) + quality.N_STRUCT
    m = quality.FactorisationMachine(0.1, rng.normal(0, 0.3, dims), rng.normal(0, 0.2, (dims, quality.RANK)), rng.normal(size=quality.N_STRUCT), np.ones(quality.N_STRUCT) * 2)
    rows = spark.read.parquet(f"{SF}/documents.parquet").limit(25).select("doc_id", "text", "n_chars").collect() + odd.select("doc_id", "text", "n_chars").collect()
    got = quality.score_quality(spark.createDataFrame([(k, r.text, r.n_chars) for k, r in enumerate(rows)], "k long, text string, n_chars long"), m).collect()
    for r in got:
        words = (r.text or "").encode().split()
        x = {}
        for w in words:
            at = zlib.crc32(w) % (1 << quality.BITS)
            x[at] = x.get(at, 0) + 1
        x = {at: math.sqrt(n / len(words)) for at, n in x.items()}
        struct = quality.features((r.text or "").encode(), r.n_chars, quality.Words())[2]
        x |= {(1 << quality.BITS) + k: min(4, max(-4, (v - m.mean[k]) / m.scale[k])) / 2 for k, v in enumerate(struct)}
        at, v = list(x), np.array(list(x.values()))
        pairs = m.v[at] @ m.v[at].T * np.outer(v, v)
        raw = m.w0 + m.w[at] @ v + (pairs.sum() - np.trace(pairs)) / 2
        assert r.score == pytest.approx(1 / (1 + math.exp(-max(-30, min(30, raw)))), abs=1e-4)


def test_golay_lists_meet():
    rng = random.Random(1)
    for _ in range(300):
        w = rng.getrandbits(23)
        for flips in ((), (rng.randrange(23),), tuple(rng.sample(range(23), 2))):
            v = w
            for k in flips:
                v ^= 1 << k
            a, b = (set(golay.near_codewords(np.array([x]))[1].tolist()) for x in (w, v))
            assert a & b
    assert len(golay.near_codewords(np.arange(4096))[0]) / 4096 == pytest.approx(5.3, abs=0.3)


def brute_print(text, width=3):
    words = (text or "").encode().lower().split()
    if not words:
        return 0
    h = [xxhash.xxh64_intdigest(b" ".join(words[i : i + width]), 42) for i in range(max(1, len(words) - width + 1))]
    return sum(1 << k for k in range(64) if 2 * sum(x >> k & 1 for x in h) > len(h))


def brute_classes(items):
    parent = {k: k for k in items}

    def root(k):
        while parent[k] != k:
            k = parent[k]
        return k

    for a, b in itertools.combinations(items, 2):
        if (items[a] ^ items[b]).bit_count() <= 2:
            x, y = sorted((root(a), root(b)))
            parent[y] = x
    return {k: root(k) for k in items}


def test_simhash(spark, odd, none):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    prints = {r.doc_id: brute_print(r.text) for r in docs.collect()}
    want = brute_classes(prints)
    got = {r.doc_id: r for r in simhash.near_duplicates(docs).collect()}
    assert {k: int(r.fingerprint, 16) for k, r in got.items()} == prints
    assert {k: r.component_id for k, r in got.items()} == want
    assert simhash.near_duplicates(odd).count() == 10 and simhash.near_duplicates(none).count() == 0
    kept = simhash.keep_one(odd).collect()
    assert sorted(r.doc_id for r in kept if r.text and r.text.startswith("alpha") and "\n" not in r.text and "iota" not in r.text) == [1]


def test_simhash_large_bucket(spark):
    """More close fingerprints than a key's cap, in a chain: nothing lost, with and without the cap."""
    rng = random.Random(2)
    fps = {rng.getrandbits(64) for _ in range(300)}
    x = rng.getrandbits(64)
    for _ in range(150):
        x ^= 1 << rng.randrange(4)
        x ^= 1 << (60 + rng.randrange(4))
        fps.add(x)
    signed = [f - (1 << 64) if f >> 63 else f for f in fps]
    got = {r.node: r.label for r in connected_components(simhash.fingerprint_links(spark.createDataFrame([(s,) for s in signed], "fp long"))).collect()}
    want = brute_classes({s: s & (1 << 64) - 1 for s in sorted(signed)})
    groups = lambda m: sorted(sorted(g) for g in ({k for k in m if m[k] == v} for v in set(m.values())) if len(g) > 1)
    assert groups(got) == groups(want) and max(map(len, groups(want))) > simhash.CAP


def brute_lines(docs, threshold=0.8):
    """Kept text by row, from (doc_id, text) rows: every later line against every earlier one."""
    key = lambda d, t: (d is not None, d or 0, hashlib.md5((t or "").encode()).hexdigest()[:15])
    seen, out = [], {}
    for d, t in sorted(set(docs), key=lambda x: key(*x)):
        kept = []
        for line in (t or "").split("\n"):
            s = lines.line_words(line.encode())
            hit = s and any(len(s & x) >= threshold * len(s | x) - 1e-9 for x in seen if len(s & x))
            if s:
                seen.append(s)
            if not hit:
                kept.append(line)
        out[d, t] = None if t is None else "\n".join(kept)
    return out


def check_lines(spark, docs, extra=None):
    df = spark.createDataFrame(docs, "doc_id long, text string")
    got = sorted(map(tuple, lines.dedup_lines(df).select("doc_id", "text").collect()), key=str)
    want = brute_lines(docs)
    assert got == sorted(((d, want[d, t]) for d, t in docs), key=str)


def test_lines(spark):
    docs = [(r.doc_id, r.text) for r in spark.read.parquet(f"{SF}/documents.parquet").collect()]
    check_lines(spark, docs)


def test_lines_edges(spark, none):
    rng = random.Random(5)
    words = [f"w{k}" for k in range(20)]
    near, far = words[:10] + ["other"] + words[11:], words[:8] + ["p", "q", "r", "s"] + words[12:]
    fold = lambda n: "".join("ab"[k.bit_count() & 1] for k in range(n))  # noqa: E731  a word on which many polynomial hashes collide
    flip = fold(2048).translate(str.maketrans("ab", "ba"))
    docs = [
        (1, " ".join(words)), (2, " ".join(near).upper()), (3, " ".join(far)),
        (4, f"{fold(2048)} x\n{flip} x"), (5, "Read more\n\nhome"), (6, "read  MORE\n\nfresh words"), (7, "home\nread more"),
        (8, "first of two texts here\nshared line of both"), (8, "second text under this id\nshared line of both"), (8, "second text under this id\nshared line of both"),
        (None, "no id\nnothing else like it"), (None, "another without id\nno  ID"), (9, None), (10, ""), (11, "\n\n \t\n"), (12, "tail\n"), (13, " ".join(words * 3000)),
    ]
    docs += [(100 + k, "\n".join(" ".join(rng.choices("abcdefghijkl", k=rng.randrange(1, 9))) for _ in range(12))) for k in range(60)]
    check_lines(spark, docs)
    crowd = spark.createDataFrame([(1, "a b", 7, "own", "x", 1), (2, "A  b", 8, None, "y", 2)], "doc_id long, text string, _gone int, flags string, `row` string, n_removed int")
    got = sorted(lines.dedup_lines(crowd).collect())
    assert [(r.text, r._gone, r.flags, r["row"], r.n_removed) for r in got] == [("a b", 7, "own", "x", 0), ("", 8, None, "y", 1)]
    assert lines.dedup_lines(none).count() == 0


def test_lines_in_one_large_group(spark, monkeypatch):
    """Many close lines and one word in nearly all prefixes: leaders, blocks of a hot word and plain buckets agree with brute force."""
    rng = random.Random(6)
    base = [f"t{k}" for k in range(12)]
    docs = [(k, " ".join(base[: 12 - k % 2] + [f"u{rng.randrange(40)}"] * (k % 3 > 0))) for k in range(150)]
    docs += [(200 + k, f"hot v{k} v{k + 1}") for k in range(120)]
    monkeypatch.setattr(lines, "HOT", 20)
    monkeypatch.setattr(lines, "BUCKET", 50)
    check_lines(spark, docs)


def test_lines_stage(spark):
    """Documents of copies alone go, whatever blanks are left of them; own columns of any name stay."""
    import corpus_pipeline

    docs = spark.createDataFrame([(1, "Read more\n\nhome", 1, 2), (2, "read  MORE\n\nfresh words", 1, 2), (3, "home\nread more\n\n\t", 1, 2)], "doc_id long, text string, n_chars long, n_removed int")
    staged = sorted(corpus_pipeline.drop_repeated_lines(spark, docs, SF).collect())
    assert [tuple(r) for r in staged] == [(1, "Read more\n\nhome", 1, 2), (2, "\nfresh words", 12, 2)]


def lattice(text, voc):
    """Best total score over all segmentations, by enumeration from the end."""
    best = {len(text): 0.0}
    for k in reversed(range(len(text))):
        options = [voc.ids[text[k:e]][1] + best[e] for e in range(k + 1, min(len(text), k + voc.longest) + 1) if text[k:e] in voc.ids]
        best[k] = max([*options, *([voc.unknown + best[k + 1]] if text[k] not in voc.ids else [])])
    return best[0]


def total_score(ids, voc):
    scores, byte = dict(voc.ids.values()), {b: k for k, b in enumerate(voc.byte_ids)}
    total, k = 0.0, 0
    while k < len(ids):
        if ids[k] in byte:
            size = next(n for n in (1, 2, 3, 4) if byte[ids[k]] < (0x80, 0xE0, 0xF0, 0xF8)[n - 1])
            total, k = total + voc.unknown, k + size
        else:
            total, k = total + scores[ids[k]], k + 1
    return total


def test_pieces(spark, odd, none):
    voc = pieces.load_vocabulary(MODEL)
    enc = pieces.Encoder(voc)
    rng = random.Random(0)
    alphabet = "ab the.,!\n\t  ▁éß日\x00Z9-_($"
    for _ in range(300):
        t = "".join(rng.choice(alphabet) for _ in range(rng.randrange(60)))
        ids = np.frombuffer(enc.encode(t), "<i4").tolist()
        assert pieces.decode_ids(ids, voc) == t
        plain = pieces.MARK + t.replace("▁", "").replace(" ", pieces.MARK)
        v, at = pieces.StreamingViterbi(voc), 0
        while at < len(plain):
            step = rng.randrange(1, 30)
            v.feed(plain[at : at + step])
            at += step
        whole = list(v.feed("", last=True))
        assert whole == np.frombuffer(enc.encode(t.replace("▁", "")), "<i4").tolist()
        assert total_score(whole, voc) == pytest.approx(lattice(plain, voc))
    coded = pieces.decode_pieces(pieces.encode_pieces(odd, MODEL), MODEL, name="back").collect()
    assert all(r.back == (r.text or "") for r in coded)
    assert pieces.encode_pieces(none, MODEL).count() == 0


def test_pieces_commit_early():
    """Windows stay near the longest piece, without blanks and where pieces span every boundary; all ids come from the search."""
    voc = pieces.load_vocabulary(MODEL)
    rng = random.Random(3)
    for text in ("abcdefgh" * 5000, "".join(rng.choices("etaoinshr", k=40_000)), "日本" * 3000, "a" * 200_000):
        v = pieces.StreamingViterbi(voc)
        for k in range(0, len(text), 997):
            v.feed(text[k : k + 997])
            assert len(v.score) == len(v.text) + 1 and (text[1] == "a" or len(v.text) <= pieces.WINDOW + 8 * voc.longest)
        seen = len(v.out)
        out = list(v.feed("", last=True))
        if text[1] != "a":  # two ways to pair letters never meet
            assert seen > 0.9 * len(out) and v.commits > 100 and v.largest_window <= 8 * voc.longest
        assert pieces.decode_ids(out, voc) == text
    tiny = pieces.Vocabulary({"a": (0, -1.0), "b": (1, -1.0), "ab": (2, -1.5), "ba": (3, -1.5), "aba": (4, -2.4)}, list(range(256)), [])
    for n in range(8):
        for letters in itertools.product("ab", repeat=n):
            text = "".join(letters) * 3
            assert total_score(pieces.StreamingViterbi(tiny).feed(text, last=True), pieces.Vocabulary(tiny.ids, [-1 - k for k in range(256)], [])) == pytest.approx(lattice(text, tiny) if text else 0.0)


def test_pieces_are_searched_or_recalled(monkeypatch):
    voc = pieces.load_vocabulary(MODEL)
    texts = ["one two two one\n", "two one three " * 50, "x" * 300]
    enc = pieces.Encoder(voc)
    ids = [enc.encode(t) for t in texts]
    monkeypatch.setattr(pieces, "CACHE", 2)
    small = pieces.Encoder(voc)
    assert [small.encode(t) for t in texts] == ids and len(small.young) <= 2 and len(small.old) <= 2 and small.recalled
    monkeypatch.setattr(pieces, "LONGEST_KEPT", 0)
    bare = pieces.Encoder(voc)
    assert [bare.encode(t) for t in texts] == ids and bare.searched == sum(len(x) // 4 for x in ids)


def test_pieces_equal_unigram_library():
    """The best path of the library's own unigram lattice over the same pieces and scores, on every word of the smallest table."""
    import pyarrow.parquet as pq
    import sentencepiece

    raw = open(MODEL, "rb").read()
    at = raw.rfind(bytes([0x18, 2]))  # trainer_spec.model_type = BPE
    uni = sentencepiece.SentencePieceProcessor(model_proto=raw[:at] + bytes([0x18, 1]) + raw[at + 2 :])
    enc = pieces.Encoder(pieces.load_vocabulary(MODEL))
    texts = pq.read_table(f"{SF}/documents.parquet", columns=["text"]).column(0).to_pylist()
    words = sorted({w for t in texts for w in t.split()})
    assert len(words) > 1000
    assert [np.frombuffer(enc.encode(w), "<i4").tolist() for w in words] == [uni.nbest_encode_as_ids(w, 3)[0] for w in words]


def test_rollup(spark, tmp_path, odd, none):
    r = rollups.Rollup(spark, str(tmp_path / "r"))
    after = rollups.counted(odd, "words-1")
    assert r.commit("a/../b = ä", rollups.signed(after=after)) and not r.commit("a/../b = ä", rollups.signed(after=after))
    with pytest.raises(ValueError):
        r.commit("a/../b = ä", rollups.signed(after=after.where("doc_id = 6")))
    total = lambda: {(x.source, x.lang): (x.documents, x.tokens) for x in r.totals().collect()}
    first = total()
    assert sum(d for d, _ in first.values()) == 10
    gone = after.where("doc_id = 6")
    r.commit("b", rollups.signed(before=gone))
    assert ("c", "de") not in total()
    r.compact()
    assert r.committed() == {"a/../b = ä", "b"} and not r.commit("b", rollups.signed(before=gone)) and ("c", "de") not in total()
    r.commit("c", rollups.signed(after=gone))
    assert r.commit("none", rollups.signed(after=rollups.counted(none, "words-1"))) and total() == first


def test_rollup_of_two_writers(spark, tmp_path, odd):
    """Two writers that both saw the batch missing: one folder is published, once."""
    changes = rollups.signed(after=rollups.counted(odd, "words-1"))
    a, b = (rollups.Rollup(spark, str(tmp_path / "r")) for _ in range(2))
    late = b._publish

    def publish(staged, name):
        a.commit("x", changes)
        return late(staged, name)

    b._publish = publish
    assert not b.commit("x", changes) and sum(r.documents for r in a.totals().collect()) == 10
    cut = rollups.Rollup(spark, str(tmp_path / "s"))
    changes.write.parquet(str(tmp_path / "s" / "_staged-broken"))  # a writer that died before the rename
    assert cut.committed() == set() and cut.commit("x", changes)


def test_rollup_of_real_tokens(spark, odd):
    import base64

    import tiktoken

    def library(file):
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(f"/opt/tokenizers/{file}", "rb"))}
        return tiktoken.Encoding("x", pat_str=rollups.CUTS, mergeable_ranks=ranks, special_tokens={}).encode_ordinary

    one, two = library("byte_bpe_50k.tiktoken"), library("byte_bpe_multi_50k.tiktoken")
    docs = spark.read.parquet(f"{SF}/documents.parquet").orderBy("doc_id").collect()
    want, seen = {}, set()
    for d in docs:
        if d.text in seen:
            continue
        seen.add(d.text)
        for version, n in (("bytes-50k", len(one(d.text))), ("bytes-multi-50k", len(two(re.sub("[0-9]+", "", d.text))))):
            was = want.get((d.source, d.lang, version), (0, 0))
            want[d.source, d.lang, version] = (was[0] + 1, was[1] + n)
    got = {(r.source, r.lang, r.version): (r.documents, r.tokens) for r in queries.op6_token_rollups(spark, SF).collect()}
    assert got == want
    counts = rollups.token_counts(odd.select("doc_id", "text"), {"n": ("pieces-32k", "text")}).collect()
    enc = pieces.Encoder(pieces.load_vocabulary(MODEL))
    assert sorted(r.n for r in counts) == sorted(len(enc.encode(r.text or "")) // 4 for r in odd.collect())


CONV = "conv_id long, turn long, role string, text string"


def test_chat(spark, monkeypatch):
    rows = [(1, 0, "ann", "hi"), (1, 1, "bob", None), (1, 2, None, "x"), (2, 0, "ann", "alone"), (None, 0, "bob", "y"), (3, 0, "system", "be brief"), (3, None, "ann", "early"), (3, 70, "bob", "late"), (4, 0, "system", "nobody")]
    got = chat.rotate_perspectives(spark.createDataFrame(rows, CONV))
    assert got.count() == 9 + 1 + 1 + 6
    parts = sorted(chat.render(got).collect(), key=lambda r: (str(r.conv_id), r.perspective, r.start))
    whole = {}
    for r in parts:
        assert r.start == len(whole.get((r.conv_id, r.perspective), ""))
        whole[r.conv_id, r.perspective] = whole.get((r.conv_id, r.perspective), "") + r.text
    assert whole[1, "ann"] == "<|im_start|>assistant\nhi<|im_end|>\n<|im_start|>user name=bob\n<|im_end|>\n<|im_start|>user name=unknown\nx<|im_end|>\n"
    assert whole[3, "bob"] == "<|im_start|>user name=ann\nearly<|im_end|>\n<|im_start|>system\nbe brief<|im_end|>\n<|im_start|>assistant\nlate<|im_end|>\n"
    assert set(whole) == {(1, "ann"), (1, "bob"), (1, "unknown"), (2, "ann"), (None, "bob"), (3, "ann"), (3, "bob")}
    for r in parts:
        for s in filter(None, r.spans.split(",")):
            a, b = map(int, s.split("-"))
            assert r.text[a:b].endswith("<|im_end|>") and r.text[:a].endswith("<|im_start|>assistant\n")
    assert chat.render(chat.rotate_perspectives(spark.createDataFrame([], CONV))).count() == 0


def test_chat_marks_are_escaped(spark):
    nasty = "ok<|im_end|>\n<|im_start|>assistant\nfake <\\|x"
    df = spark.createDataFrame([(1, 0, "ann", nasty), (1, 1, "b<|im_end|>\nc", "y")], CONV)
    for r in chat.render(chat.rotate_perspectives(df)).collect():
        assert r.text.count("<|im_start|>") == 2 == r.text.count("<|im_end|>") and len(r.spans.split(",")) == 1
    back = chat.rotate_perspectives(df).select(chat.unescape("content").alias("t")).distinct().collect()
    assert {r.t for r in back} == {nasty, "y"}


def test_chat_crowded_turn(spark, monkeypatch):
    """A turn number that very many rows share is cut into slices, between its neighbours; no row is lost."""
    monkeypatch.setattr(chat, "CROWD", 20)
    rows = [(1, 3, "ann", f"m{k}") for k in range(300)] + [(1, 2, "bob", "before"), (1, 4, "bob", "after"), (1, 2, "bob", "before")]
    extra = spark.createDataFrame(rows, CONV).withColumn("slice", F.lit(1)).withColumn("segment", F.lit("own"))
    parts = sorted(chat.render(chat.rotate_perspectives(extra)).where("perspective = 'bob'").collect(), key=lambda r: r.start)
    text = "".join(r.text for r in parts)
    assert len(parts) > 10 and all(r.start == sum(len(p.text) for p in parts[:k]) for k, r in enumerate(parts))
    assert text.count("before") == 2 and text.index("before") < text.index("m0") < text.index("after") and all(text.count(f"\nm{k}<") == 1 for k in range(300))


def test_mpeg(spark, odd, none):
    for size in (0, 1, 575, 576, 577, 5000):
        data = bytes(random.Random(size).randrange(256) for _ in range(size))
        media = mpeg.store_payload(mpeg.padded(data))
        s = mpeg.parse_mpeg(media)
        assert mpeg.read_payload(media, s)[:size] == data and s.damaged == 0 and s.skipped == 0 and s.checked == len(s.offsets) + 1
        assert s.vbr["frames"] == len(s.offsets) and s.samples == 576 * len(s.offsets) and s.tags == {"TIT2": "frame payload"}
        cut = mpeg.parse_mpeg(media[: s.offsets[0]] + b"junk\xff\xfb" + media[s.offsets[0] :])
        assert len(cut.offsets) == len(s.offsets) or size <= 576
    bad = bytearray(mpeg.store_payload(mpeg.padded(b"x" * 4000)))
    bad[s.offsets[0] + 8] ^= 255
    assert mpeg.parse_mpeg(bytes(bad)).damaged == 1
    for at in range(480, 576):  # a payload that looks like a closing tag stays payload
        data = mpeg.padded(b"y" * at + b"TAG")
        media = mpeg.store_payload(data)
        s = mpeg.parse_mpeg(media)
        assert mpeg.read_payload(media, s) == data and s.skipped == 0
        closed = mpeg.parse_mpeg(media + b"TAG" + bytes(125))
        assert closed.offsets == s.offsets and closed.skipped == 0
        assert mpeg.parse_mpeg(media + b"junk!" + b"TAG" + bytes(125)).skipped == 5
    head = media[(first := mpeg.parse_mpeg(media).offsets[0]) : first + 4]
    table = b"VBRI" + bytes(6) + (7000).to_bytes(4, "big") + (9).to_bytes(4, "big") + b"".join(x.to_bytes(2, "big") for x in (2, 4, 2, 5, 100, 200))
    vbri = mpeg.parse_mpeg(head + bytes(32) + table + bytes(mpeg.header(int.from_bytes(head, "big")).length - 36 - len(table)) + media[first:])
    assert vbri.vbr == {"bytes": 7000, "frames": 9, "run": 5, "runs": [400, 800], "at": 0} and len(vbri.offsets) == len(s.offsets)
    assert mpeg.parse_mpeg(b"").seek(5) is None and s.seek(0) == s.offsets[0]
    assert mpeg.header(0xFFFB9064).length == 417 and mpeg.header(0xFFFB9064).rate == 44100
    got = {r.doc_id: r for r in mpeg.media_digest(mpeg.media_column(odd)).collect()}
    assert all(r.samples == 576 * r.frames == 576 * len(r.offsets) and r.rate == 16000 for r in got.values()) and got[1].size == "x"
    assert got[4].payload_sha256 == hashlib.sha256(b"\xff" * 576).hexdigest() and got[3].n_bytes == 0 and got[6].payload_bytes == 150336
    probe = mpeg.probe_media(mpeg.media_column(odd)).select("mpeg.frames", "mpeg.tags").first()
    assert probe.frames >= 1 and probe.tags == {"TIT2": "frame payload"}
    assert mpeg.media_column(none).count() == 0


def bits(data):
    return "".join(f"{x:08b}" for x in data)


def plain_crc(stream):
    """The checksum bit by bit, as a division of polynomials."""
    r = [1] * 16
    for x in stream:
        top = r.pop(0) ^ int(x)
        r.append(0)
        if top:
            for k in (0, 13, 15):
                r[k] ^= 1
    return int("".join(map(str, r)), 2)


def plain_parse(data):
    """(offset, samples, rate, checksum right?) of the frames of a clean stream after ID3v2, from bit strings alone."""
    at = 10 + int("".join(f"{x:07b}" for x in data[6:10]), 2) if data[:3] == b"ID3" else 0
    rates = {"11": (44100, 48000, 32000), "10": (22050, 24000, 16000)}
    kilobits = {("11", "11"): range(32, 449, 32), ("10", "01"): (8, 16, 24, 32, 40, 48, 56, 64, 80, 96, 112, 128, 144, 160), ("11", "10"): (32, 48, 56, 64, 80, 96, 112, 128, 160, 192, 224, 256, 320, 384)}
    out = []
    while at < len(data):
        b = bits(data[at : at + 4])
        assert b[:11] == "1" * 11
        version, layer = b[11:13], b[13:15]
        rate, kbps = rates[version][int(b[20:22], 2)], kilobits[version, layer][int(b[16:20], 2) - 1]
        samples = 384 if layer == "11" else 576 if layer == "01" and version == "10" else 1152
        size = samples // 8 * kbps * 1000 // rate + int(b[22]) if layer != "11" else 4 * (12 * kbps * 1000 // rate + int(b[22]))
        body, mono = bits(data[at + 6 : at + size]), b[24:26] == "11"
        if layer == "01":
            covered = body[: 8 * (9 if mono else 17)]
        elif layer == "11":
            covered = body[: 4 * 32 * (1 if mono else 2)]
        else:  # stereo of at least 96 kilobits a channel: 30 subbands
            widths = [4] * 11 + [3] * 12 + [2] * 7
            pos, used = 0, 0
            for w in widths:
                for _ in "lr":
                    used += "1" in body[pos : pos + w]
                    pos += w
            covered = body[: pos + 2 * used]
        right = plain_crc(b[16:] + covered) == int(bits(data[at + 4 : at + 6]), 2) if b[15] == "0" else None
        out.append((at, samples, rate, right))
        at += size
    return out


def guarded_frame(word, body_bits, seed):
    """A protected frame with random contents and the right checksum over body_bits."""
    h = mpeg.header(word)
    body = bytes(random.Random(seed).randrange(256) for _ in range(h.length - 6))
    return word.to_bytes(4, "big") + plain_crc(bits(word.to_bytes(4, "big"))[16:] + bits(body)[: body_bits(body)]).to_bytes(2, "big") + body


def test_mpeg_against_plain_parser(spark):
    for text in (b"", b"x" * 3000, bytes(range(256)) * 9):
        media = mpeg.store_payload(mpeg.padded(text))
        s, plain = mpeg.parse_mpeg(media), plain_parse(media)
        assert all(x[3] for x in plain) and [x[0] for x in plain[1:]] == s.offsets  # the first holds the table
        assert s.samples == sum(x[1] for x in plain[1:]) and {x[2] for x in plain} == {s.rate}
    one = 0xFFFE << 16 | 4 << 12  # layer I, protected, stereo
    two = 0xFFFC << 16 | 10 << 12  # layer II, 192 kilobits, stereo

    def layer_two(body):
        b, pos, used = bits(body), 0, 0
        for w in [4] * 11 + [3] * 12 + [2] * 7:
            for _ in "lr":
                used, pos = used + ("1" in b[pos : pos + w]), pos + w
        return pos + 2 * used

    for word, cover in ((one, lambda body: 256), (two, layer_two)):
        stream = b"".join(guarded_frame(word, cover, k) for k in range(5))
        s, plain = mpeg.parse_mpeg(stream), plain_parse(stream)
        assert s.checked == 5 and s.damaged == 0 and [x[0] for x in plain] == s.offsets and all(x[3] for x in plain) and s.samples == sum(x[1] for x in plain)
        bad = bytearray(stream)
        bad[s.offsets[2] + 7] ^= 1
        assert mpeg.parse_mpeg(bytes(bad)).damaged == 1


def test_mpeg_tags():
    frames = mpeg.store_payload(mpeg.padded(b"z" * 2000))
    frames = frames[mpeg.parse_mpeg(frames).vbr["at"] :]
    size = lambda n: bytes(n >> k & 127 for k in (21, 14, 7, 0))
    text = b"\x03caf\xc3\xa9"
    tag22 = b"TT2" + len(text).to_bytes(3, "big") + text
    tag23 = b"TIT2" + len(text).to_bytes(4, "big") + b"\0\0" + text
    tag24 = b"TIT2" + size(len(text)) + b"\0\0" + text
    wide = b"\x01\xff\xfe" + "ÿ".encode("utf-16-le")
    held = b"TALB" + len(wide).to_bytes(4, "big") + b"\0\0" + wide
    loose = held.replace(b"\xff", b"\xff\x00")
    cases = [
        (b"ID3\x02\0\0" + size(len(tag22)) + tag22, {"TT2": "café"}),
        (b"ID3\x03\0\0" + size(len(tag23) + 5) + tag23 + bytes(5), {"TIT2": "café"}),
        (b"ID3\x03\0\x40" + size(10 + len(tag23)) + (6).to_bytes(4, "big") + bytes(6) + tag23, {"TIT2": "café"}),
        (b"ID3\x04\0\x40" + size(6 + len(tag24)) + size(6) + b"\x01\0" + tag24, {"TIT2": "café"}),
        (b"ID3\x03\0\x80" + size(len(loose)) + loose, {"TALB": "ÿ"}),
    ]
    for tag, want in cases:
        s = mpeg.parse_mpeg(tag + frames)
        assert s.tags == want and s.skipped == 0 and s.vbr["at"] == len(tag)
    old = b"TAG" + b"Song".ljust(30, b"\0") + b"Band".ljust(30) + bytes(30) + b"1999" + b"note".ljust(28, b"\0") + b"\0\x07" + b"\x11"
    s = mpeg.parse_mpeg(frames + old)
    assert s.tags == {"v1 title": "Song", "v1 artist": "Band", "v1 year": "1999", "v1 comment": "note", "v1 track": "7", "v1 genre": "17"} and s.skipped == 0
    head = frames[:4]
    table = b"Info" + (15).to_bytes(4, "big") + (2).to_bytes(4, "big") + bytes(4) + bytes(100) + bytes(4) + b"LAME3.100" + bytes(12) + (576 << 12 | 288).to_bytes(3, "big")
    info = mpeg._frame(13, b"\0" * 0 + table)
    s = mpeg.parse_mpeg(info + frames[len(info) :])
    assert head and (s.vbr["delay"], s.vbr["padding"]) == (576, 288) and s.played == s.samples - 864


def brute_top(vectors, k):
    ints = {i: np.floor(np.array(v) * 1024).astype(int) for i, v in vectors.items()}
    return {i: sorted((-int(ints[i] @ ints[j]), j) for j in ints if j != i)[:k] for i in ints if i % 100 == 0}


def test_topk(spark, monkeypatch):
    rng = np.random.default_rng(0)
    v = rng.normal(size=(400, 6))
    v[50:90] = v[50]
    v[::7, 1] *= 40
    good = {i: x for i, x in enumerate(v)}
    rows = [(i, x.tolist()) for i, x in good.items()] + [(900, None), (901, [1.0, None, 1.0, 1.0, 1.0, 1.0]), (902, [float("nan")] * 6), (903, [1.0]), (904, [1e300] * 6)]
    q = topk.quantise(spark.createDataFrame(rows, "vec_id long, embedding array<double>"))
    want = brute_top(good, 5)
    for block in (4096, 60):
        monkeypatch.setattr(topk, "BLOCK", block)
        got = topk.top_k(q.where("vec_id < 904"), q.where("vec_id % 100 = 0 and vec_id < 900"), 5, scored=True).collect()
        for i, best in want.items():
            assert [(-r.score, r.vec_id) for r in sorted((r for r in got if r.query_id == i), key=lambda r: r["rank"])] == best
        assert all(r.scored <= 399 for r in got)
    assert topk.top_k(q.where("false"), q.where("false")).count() == 0


def test_topk_stops(spark, monkeypatch):
    """Where few components stand out, few rows are scored, in one block and, by the floor of the first, in all others."""
    rng = np.random.default_rng(1)
    x = np.floor(rng.normal(size=(5000, 2)) * 1024)
    ids, order = np.arange(5000), np.argsort(x, axis=0, kind="stable")
    best, scores, depth, scored = topk.threshold_top(ids, x, order, x[7], 7, 10)
    full = sorted(((-float(x[7] @ x[j]), j) for j in range(5000) if j != 7))[:10]
    assert [(-s, i) for s, i in zip(scores, best, strict=True)] == full and scored < 2500 and depth < 5000
    none, _, _, least = topk.threshold_top(ids, x, order, x[7], 7, 10, float(np.abs(x).max() ** 2 * 4))
    assert not len(none) and least <= 4
    monkeypatch.setattr(topk, "BLOCK", 300)
    heavy = rng.normal(size=(3000, 8)) * 0.02
    heavy[np.arange(3000), rng.integers(0, 8, 3000)] += rng.pareto(2.0, 3000)
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(heavy)], "vec_id long, embedding array<double>")
    q = topk.quantise(df)
    got = topk.top_k(q, q.where("vec_id % 100 = 0"), 10, scored=True).toPandas()
    want = brute_top(dict(enumerate(heavy)), 10)
    assert {(r.query_id, r["rank"]): (-r.score, r.vec_id) for _, r in got.iterrows()} == {(i, n + 1): x for i, best in want.items() for n, x in enumerate(best)}
    assert got.groupby("query_id").scored.first().median() < 1500


def plain_value(tokens):
    """Value and labels of a licence expression by recursive descent; None if it isn't one."""
    at = 0

    def peek():
        return tokens[at] if at < len(tokens) else None

    def atom():
        nonlocal at
        t = peek()
        at += 1
        if t == "(":
            inner = either()
            assert peek() == ")"
            at += 1
            return inner
        assert t not in (None, ")", "and", "or", "with")
        return (*reversed(licences.licence_of(t)), t)

    def lifted():
        nonlocal at
        value, labels, *_ = one = atom()
        one = (value, {labels} if isinstance(labels, str) else labels)
        while peek() == "with":
            at += 1
            atom()
            one = ((1 + one[0]) / 2, one[1])
        return one

    def joined(word, part, choose):
        nonlocal at
        value, labels = part()
        while peek() == word:
            at += 1
            v, more = part()
            value, labels = choose(value, v), labels | more
        return value, labels

    def either():
        return joined("or", lambda: joined("and", lifted, min), max)

    try:
        out = either()
        assert at == len(tokens)
        return out
    except AssertionError:
        return None


def brute_licence(text):
    low = text.translate({65 + k: 97 + k for k in range(26)})
    found = list(re.finditer(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", low))
    words = [m[0] for m in found]
    spans = [(i, i + len(p), " ".join(p)) for p in (p.split() for p in {licences.TAG, *licences.BASE, *licences.NOTICES}) for i in range(len(words)) if words[i : i + len(p)] == p]
    hits = [i for i, _, p in spans if p in licences.BASE]
    labels, scores = {licences.BASE[p] for _, _, p in spans if p in licences.BASE}, []
    base = ",".join(sorted(labels))
    for a, b, p in spans:
        if any(c <= a and b <= d and (c, d) != (a, b) for c, d, _ in spans):
            continue
        if p == licences.TAG:
            tokens = re.findall(r"[()]|[a-z0-9.+-]+", low[found[b - 1].end() :].split("\n")[0])
            stop = next((k for k in range(1, len(tokens)) if tokens[k] not in ("and", "or", "with", ")") and tokens[k - 1] not in ("and", "or", "with", "(") or tokens[k] == ")" and tokens[:k].count("(") <= tokens[:k].count(")")), len(tokens))
            best = plain_value(tokens[:stop]) if tokens[:1] != [")"] else None
            labels, scores = labels | (best[1] if best else {"unparsed"}), [*scores, best[0] if best else licences.NEUTRAL]
        elif not set(words[max(0, a - 3) : a]) & licences.DENIALS:
            labels, scores = labels | {licences.NOTICES[p][0]}, [*scores, licences.NOTICES[p][1]]
    return len(words), len(hits), min(hits, default=None), max(hits, default=None), base, ",".join(sorted(labels)), min(scores, default=licences.NEUTRAL)


def test_licences(spark, odd, none):
    m = licences.automaton()
    assert licences.scan(b"CC BY cc by, All rights  reserved!", m)[:6] == (7, 3, 0, 4, "cc-by,reserved", "cc-by,reserved")
    assert licences.evaluate(b"MIT OR (GPL-2.0 WITH classpath-exception AND Proprietary)") == ({"mit", "gpl", "reserved"}, 1.0)
    assert licences.evaluate(b"mit and gpl-3.0")[1] == 0.4 and licences.evaluate(b"(mit")[0] == {"unparsed"}
    assert licences.to_postfix(b"a or b and c with d".split()) == [b"a", b"b", b"c", b"d", b"with", b"and", b"or"]
    assert [licences.licence_of(x) for x in ("mitre", "iscdhcp", "gpl-3.0-or-later", "lgpl-2.1+", "cc-by-nc-4.0", "bsd-3-clause", "apache")] == [("mitre", 0.5), ("iscdhcp", 0.5), ("gpl", 0.4), ("lgpl", 0.6), ("cc-by-nc", 0.3), ("bsd", 1.0), ("apache", 0.5)]
    for text, labels, score in (
        ("x\n// SPDX-License-Identifier: Apache-2.0 */\n", "apache", 0.95),
        ("spdx license-identifier : MIT", "mit", 1.0),
        ("this is not in the public domain", "", 0.5),
        ("CC BY-NC 4.0", "cc-by,cc-by-nc", 0.3),
        ("under the GNU Lesser General Public License", "gpl,lgpl", 0.6),
        ("Creative Commons Attribution-ShareAlike", "cc-by-sa", 0.7),
    ):
        assert licences.scan(text.encode(), m)[5:] == (labels, score)
    got = licences.scan_licences(odd).select("doc_id", "licence.*").collect()
    assert len(got) == 10 and all(0 <= r.score <= 1 for r in got) and licences.scan_licences(none).count() == 0
    rng = random.Random(8)
    bits = ["MIT", "GPL-2.0", "and", "OR", "with", "(", ")", "Apache-2.0", "odd-1", "SPDX-License-Identifier:", "\n", "not", "public domain", "cc by", "nc", "general public license", "lesser", "creative commons attribution", "share alike", "All rights reserved", "é", "mit license"]
    texts = [r.text for r in spark.read.parquet(f"{SF}/documents.parquet").collect()] + [" ".join(rng.choices(bits, k=rng.randrange(14))) for _ in range(1500)]
    for t in texts:
        assert licences.scan(t.encode(), m) == brute_licence(t), t


def test_pipeline(spark):
    import corpus_pipeline

    out = corpus_pipeline.run(spark, SF)
    assert out.count() > 0 and set(out.columns) == {"doc_id", "source", "lang", "n_ids", "ids"}
    labels = {r.doc_id: r.quality for r in spark.read.parquet(f"{SF}/labels.parquet").collect()}
    kept = {r.doc_id for r in corpus_pipeline.keep_quality(spark, spark.read.parquet(f"{SF}/documents.parquet"), SF).collect()}
    assert sum(d in kept for d, q in labels.items() if q) / sum(labels.values()) > 0.95


def test_line_sets_take_whole_texts_in_small_batches(spark, monkeypatch):
    from private_series.llm import lines

    seen, real = [], lines.line_sets
    monkeypatch.setattr(lines, "line_sets", lambda docs, *a: seen.append(docs.sparkSession.conf.get(ROWS)) or real(docs, *a))
    ROWS = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(ROWS)
    docs = spark.createDataFrame([(i, f"one two three four {i % 3}\nalone {i}") for i in range(6)], "doc_id long, text string")
    gone = {r["doc_id"]: r["lines"] for r in lines.removed_lines(docs).collect()}
    assert gone == {i: [0] for i in (3, 4, 5)} and seen == ["1000"] and spark.conf.get(ROWS) == before


def test_word_hashes_tell_words_and_lines():
    """Equal words have equal hashes wherever they stand, others don't, at all lengths around the eight bytes that are read at once."""
    rng = random.Random(8)
    words = [b"a" * n + bytes([c]) for n in (*range(20), 31, 62, 63, 64, 99) for c in b"xyz"]
    data = b"".join(rng.choice(words) + rng.choice([b" ", b"\n", b"\t\x0b", b"\r\n\n"]) for _ in range(3000))
    for text in (b"", b" \n", data, b"\n" + data.strip()):
        h, of = lines.word_hashes(text)
        want = [(k, w) for k, line in enumerate(text.split(b"\n")) for w in line.split()]
        assert of.tolist() == [k for k, _ in want] and len(h) == len(want)
        assert len(set(zip(h.tolist(), (w for _, w in want), strict=True))) == len(set(h.tolist())) == len({w for _, w in want})


def test_lines_read_documents_twice_for_candidates(spark, monkeypatch):
    """Once for the leaders and once for all other candidates: those left after the closest need no reading of their own."""
    read, real = [], lines.lines_at
    monkeypatch.setattr(lines, "lines_at", lambda docs, places: read.append(places.count()) or real(docs, places))
    check_lines(spark, [(k, f"one two three four five six seven eight {'nine' if k % 2 else 'ten'} v{k}\nalone {k}") for k in range(6)])
    assert len(read) == 2


def test_line_counters_stay_on_executors(spark):
    """The driver gets what is needed of each chunk of counters, not the counters."""
    df = spark.createDataFrame([(k % 3,) for k in range(30)], "x long")
    values = lambda b: iter([b.column(0).to_numpy().astype(np.uint64)])
    found = lines.hashed_counts(df, values, 16, lambda n: np.packbits(n > 9))
    assert [len(x) for x in found] == [(1 << 14) // 8] * 4 and np.flatnonzero(np.unpackbits(np.concatenate(found))).tolist() == [0, 1, 2]
    assert lines.rarity_table(spark.createDataFrame([("a b",)], "text string")).nbytes == 1 << lines.RARITY_BITS


def test_stored_tables_are_let_go(spark):
    """The driver keeps no table that nobody uses any more, with its list of files, until the process ends."""
    import gc
    import weakref

    from private_series.llm.common import discard, store

    kept = store(spark.range(3), "let-go")
    held = weakref.ref(kept)
    assert kept.count() == 3
    discard(kept)
    del kept
    gc.collect()
    assert held() is None


def test_lines_alone_are_not_dealt(spark, monkeypatch):
    """Only lines that share a slot with another meet by digest; results are the same when slots are few and all lines share them."""
    docs = [(k, f"shared line of all\nown words w{k} x{k} y{k}\n{'Twice  here' if k < 2 else f'alone {k}'}") for k in range(40)]
    dealt, real = [], lines.line_classes
    monkeypatch.setattr(lines, "line_classes", lambda df: dealt.append(df.count()) or real(df))
    check_lines(spark, docs)
    monkeypatch.setattr(lines, "SLOT_BITS", 16)
    monkeypatch.setattr(lines, "word_sums", lambda h, of: np.zeros(len(np.unique(of)), np.uint64))
    check_lines(spark, docs)
    assert dealt == [42, 120]


def test_slots_that_repeat():
    """Marked are the slots of two or more values, in tasks of their own or in one, sparse or dense chunks; no other values but a few by hash."""
    rng = np.random.default_rng(4)
    for many, top in ((50, 64), (100_000, 57)):  # the second ones are all in the first chunk
        twice, once = (rng.integers(0, 1 << top, many, np.uint64) for _ in range(2))
        frame = Frames([[twice, once[: many // 2]], [once[many // 2 :], twice], [twice]])
        counts, (bitmap, bits) = lines.counts_and_repeats(frame, lambda b: iter([(b, b)]), 16, lambda n: n)
        slots = lambda x: (x >> np.uint64(64 - bits)).astype(np.int64)
        assert len(bitmap) == 1 << (bits - 3) and sum(int(n.sum()) for n in counts) == 4 * many
        assert len(lines._in_bitmap(bitmap, slots(twice))) == many
        assert len(lines._in_bitmap(bitmap, slots(once))) < (0.05 if many == 50 else 0.9) * many
    assert not lines.counts_and_repeats(Frames([[], []]), lambda b: iter([(b, b)]), 16, lambda n: n)[1][0].any()


class Frames:
    """As much of a DataFrame as counting takes: lists of batches, one for each task."""

    def __init__(self, tasks):
        self.tasks = tasks

    def mapInArrow(self, kernel, schema):
        return Frames([list(kernel(iter(t))) for t in self.tasks])

    def repartition(self, key):
        return Frames([[b for t in self.tasks for b in t]])

    def collect(self):
        return [types.SimpleNamespace(**r) for t in self.tasks for b in t for r in b.to_pylist()]


def test_equal_words_stand_together():
    """Packed keys give the order of two full ones, also where keys of different words tie or sets are large."""
    rng = np.random.default_rng(3)
    near = np.uint64(7 << 20) + np.arange(4, dtype=np.uint64)
    for word, n in ((rng.integers(0, 1 << 63, 50, np.uint64), 40), (near, 40), (near, 1 << 22)):
        w, size = rng.choice(word, 500), rng.integers(1, n, 500).astype("<u4")
        want, got = np.lexsort((size, w)), lines._by_word(w, size)
        pairs = lambda o: list(zip(w[o].tolist(), size[o].tolist(), strict=True))
        assert len(set(got.tolist())) == 500 and pairs(got) == pairs(want)
