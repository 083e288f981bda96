"""The text operators against brute force, round trips and the cases each must define."""

import collections
import hashlib
import math
import re

import numpy as np
import pytest
from pyspark.sql import functions as F

from motifclust.llm.decontaminate import contamination, drop_contaminated, pattern_tables, search
from motifclust.llm.exact_substrings import remove_repeats
from motifclust.llm.language_model import VOCABULARY as MODEL_VOCABULARY
from motifclust.llm.language_model import CLUSTERS, CONTEXT, DIM, HEAD_IDS, ROWS, WINDOW, AttentionModel, Classes, Spelling, Trainer, _counts, fit_counts, fit_model, held_out, lowered, score_documents
from motifclust.llm.line_templates import dedup_lines, drop_recurring_lines
from motifclust.llm.near_duplicates import drop_near_duplicates, near_duplicates
from motifclust.llm.packing import VOCABULARY, SegmentIds, pack, pack_documents
from motifclust.llm.quality import fit_rules, judge, learn_rules
from motifclust.llm.suffix_array import permuted_prefixes, sort_suffixes
from motifclust.llm.toxicity import fit_label_model, learn, score
from motifclust.llm.url_filter import judge_urls, split_url
from motifclust.llm.warc import build_record, parse_record, read_warc, write_warc

DOC = "doc_id long, text string, n string"


def words(rng, n, vocabulary=400):
    return [f"w{rng.integers(vocabulary)}" for _ in range(n)]


def docs_of(spark, texts):
    return spark.createDataFrame([(k, t, "x") for k, t in enumerate(texts)], DOC)


def rows(df):
    return sorted(map(tuple, df.collect()), key=repr)


def test_suffix_array_and_prefixes_against_sorting():
    rng = np.random.default_rng(1)
    for _ in range(60):
        x = np.concatenate([rng.integers(1, rng.integers(2, 6), rng.integers(1, 80)), [0]])
        want = sorted(range(len(x)), key=lambda i, x=x: x[i:].tolist())
        for alphabet in (6, 2000):
            assert sort_suffixes(x, alphabet).tolist() == want
        room = np.arange(len(x), 0, -1)
        got = permuted_prefixes(x.astype(np.uint8), np.array(want), room, 20)
        for a, b in zip(want, want[1:], strict=False):
            n = 0
            while n < min(len(x) - a, len(x) - b, 20) and x[a + n] == x[b + n]:
                n += 1
            assert got[b] == n


def brute_repeats(texts, length):
    raw = [(t or "").encode() for t in texts]
    seen = collections.Counter(x[k : k + length] for x in raw for k in range(len(x) - length + 1))
    out = []
    for x in raw:
        gone = np.zeros(len(x), bool)
        for k in range(len(x) - length + 1):
            if seen[x[k : k + length]] > 1:
                gone[k : k + length] = True
        rest = np.frombuffer(x, np.uint8)[~gone].tobytes()
        spans = int((np.diff(np.concatenate([[0], gone.astype(int)])) == 1).sum())
        out.append((len(x), int(gone.sum()), spans, hashlib.sha256(rest).hexdigest()))
    return sorted(out, key=repr)


@pytest.mark.parametrize("most_snippets", [20_000, 1])
def test_exact_substrings(spark, most_snippets):
    rng = np.random.default_rng(2)
    passage = " ".join(words(rng, 160))
    texts = [" ".join(words(rng, 90)) + passage[a:b] + "é" + " ".join(words(rng, 60)) for a, b in ((0, 600), (50, 500), (20, 430), (0, 390))]
    texts += [texts[0], None, "", "ab" * 500, "short"]
    df = docs_of(spark, texts).union(docs_of(spark, texts).filter("doc_id = 8"))  # a repeated row
    got = rows(remove_repeats(df, most_snippets=most_snippets).select("n_bytes", "n_removed", "n_spans", "kept_sha256"))
    assert got == brute_repeats([*texts, texts[8]], 400)


def test_exact_substrings_of_periodic_texts(spark):
    """Equal grams in one window, on both sides of byte 4096: the anchor follows the string, not its place."""
    rng = np.random.default_rng(12)
    texts = []
    for period in (1, 2, 7, 150, 199, 201, 260):
        unit = "".join(rng.choice(list("abcdef"), period))
        for before, n in ((3800, 500), (3890, 401), (3701, 412), (0, 400), (4090, 430)):
            texts.append("".join(rng.choice(list("uvwxyz"), before)) + (unit * n)[:n] + "".join(rng.choice(list("uvwxyz"), 50)))
    got = rows(remove_repeats(docs_of(spark, texts)).select("n_bytes", "n_removed", "n_spans", "kept_sha256"))
    assert got == brute_repeats(texts, 400)


def test_passages_of_over_fifty_words(spark):
    rng = np.random.default_rng(13)
    shared = [f"p{k}" for k in range(51)]
    texts = [" ".join([*words(rng, a), *shared[:n], *words(rng, b)]) for a, b, n in ((80, 10, 51), (0, 200, 51), (60, 60, 50), (9, 9, 51), (70, 0, 30))]
    same = " ".join(words(rng, 100))
    texts += [same, same, " ".join(["x", *["periodic"] * 80]), " ".join([*["periodic"] * 52, "y"]), "", None]
    got = {r["doc_id"]: r["passage"] for r in remove_repeats(docs_of(spark, texts)).collect()}
    assert [k for k, found in got.items() if found] and sorted(k for k, found in got.items() if found) == [0, 1, 3, 5, 6, 7, 8]


def test_near_duplicates_around_a_star(spark):
    """Many copies of one text, most too far apart for a link: found as by all pairs."""
    rng = np.random.default_rng(14)
    base, texts = words(rng, 160, 10**9), []
    for k in range(120):
        w = list(base)
        for j in rng.integers(0, len(w), rng.integers(0, 16)):
            w[j] = f"e{rng.integers(40)}" if k % 3 else f"e{k}x{j}"
        texts.append(" ".join(w[: len(w) - int(rng.integers(0, 30))]))
    sets = [{tuple(w[i : i + 5]) for i in range(len(w) - 4)} for w in (t.split() for t in texts)]
    group = list(range(len(texts)))
    for _ in range(8):
        for a in range(len(texts)):
            for b in range(len(texts)):
                if 100 * len(sets[a] & sets[b]) >= 75 * len(sets[a] | sets[b]):
                    group[a] = group[b] = min(group[a], group[b])
    got = {r["doc_id"]: r["component_id"] for r in near_duplicates(docs_of(spark, texts)).collect()}
    assert [got[k] for k in range(len(texts))] == group
    assert 1 < len(set(group)) < len(texts)


def test_near_duplicates_against_all_pairs(spark):
    rng = np.random.default_rng(3)
    base = words(rng, 120)
    texts = [" ".join(base)]
    for k in range(14):
        w = list(base)
        for j in rng.integers(0, len(w), k):
            w[j] = f"edit{k}x{j}"
        texts.append(" ".join(w))
    texts += [" ".join(words(rng, n)) for n in (1, 3, 50, 300)] + ["", None, "  \t", "One two", "one TWO", " ".join(base)]
    sets = []
    for t in texts:
        w = re.findall(r"[^\x20\x09-\x0D]+", (t or "").lower())
        sets.append({tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set())
    group = list(range(len(texts)))
    for _ in texts:
        for a in range(len(texts)):
            for b in range(len(texts)):
                if sets[a] and 100 * len(sets[a] & sets[b]) >= 75 * len(sets[a] | sets[b]):
                    group[b] = min(group[a], group[b])
    got = {r["doc_id"]: r for r in near_duplicates(docs_of(spark, texts)).collect()}
    assert [got[k]["component_id"] for k in range(len(texts))] == group
    assert [got[k]["n_shingles"] for k in range(len(texts))] == [len(s) for s in sets]
    kept = drop_near_duplicates(docs_of(spark, texts))
    assert kept.columns == ["doc_id", "text", "n"] and kept.count() == len(set(group))
    assert near_duplicates(docs_of(spark, []) if texts == [] else spark.createDataFrame([], DOC)).count() == 0


def test_warc_shards_follow_bytes_not_ids(spark, tmp_path):
    """An id far out, ids far apart and many null ids: every shard holds about what it should, wherever rows lie."""
    pages = [(k, f"http://a/{k}", "x" * 500 + str(k)) for k in range(300)] + [(2**62, "u", "y" * 500), (-(2**62), "u", "z" * 500)]
    pages += [(None, f"http://n/{k}", "n" * 500 + str(k)) for k in range(200)]
    df = spark.createDataFrame(pages, "page_id long, url string, html string")
    made = {}
    for name, table in (("a", df), ("b", df.repartition(7))):
        manifest = write_warc(table, f"file://{tmp_path}/{name}", shard_bytes=50_000)
        made[name] = [(e["file"], e["sha256"]) for e in manifest]
        by_shard = collections.Counter()
        for e in manifest:
            by_shard[e["shard"]] += e["records"]
        assert len(by_shard) >= 10 and max(by_shard.values()) <= 50
    assert made["a"] == made["b"]
    back = read_warc(spark, f"file://{tmp_path}/a")
    assert sorted((r["page_id"] is None, r["page_id"] or 0, r["payload"]) for r in back.collect()) == sorted((p[0] is None, p[0] or 0, p[2].encode()) for p in pages)


def test_url_rules_mean_the_same_mapped_and_joined(spark):
    rules = [("block", "Example.com/en/"), ("block", "org"), ("allow", "b.org/é/"), ("block", "b.org/é/x"), ("allow", "ORG/"), ("allow", "")]
    urls = ["http://www.EXAMPLE.com/en/1", "http://a.org", "http://b.org/é/1", "http://b.org/é/xy", "http://c.net/", "http://", None, "no", "http://é.org/é"]
    pages = spark.createDataFrame([(k, u) for k, u in enumerate(urls)] * 2, "page_id long, url string")
    mapped, joined = (rows(judge_urls(pages, rules, max_mapped_bytes=most)) for most in (1 << 20, 0))
    assert mapped == joined
    got = {r[0]: r[3:] for r in mapped}
    assert got[0] == ("example.com/en/", "block") and got[1] == ("org/", "block") and got[2] == ("b.org/é/", "allow") and got[3] == ("b.org/é/x", "block")


def test_packing_does_not_depend_on_the_deal(spark):
    rng = np.random.default_rng(15)
    df = docs_of(spark, [" ".join(words(rng, int(n))) for n in rng.integers(0, 900, 40)])
    one, other = (rows(pack_documents(t, sizes=(256, 512), shard_tokens=5000)) for t in (df, df.repartition(5)))
    assert one == other and len({r[5] for r in one}) > 1


def brute_quality(text):
    """Words, characters of words, symbols, repeated lines and repeated words of a text, by plain loops."""
    cut = lambda t: re.findall(r"[^\x20\x09-\x0D]+", t)
    w, seen, dup = cut(text or ""), set(), 0
    for line in (text or "").split("\n"):
        if cut(line):
            dup += line in seen
            seen.add(line)
    windows = collections.Counter(tuple(w[k : k + 3]) for k in range(len(w) - 2))
    inside = {j for k in range(len(w) - 2) if windows[tuple(w[k : k + 3])] > 1 for j in range(k, k + 3)}
    failed = len(w) < 50 or 100 * len(inside) > 50 * len(w)
    return len(w), sum(map(len, w)), sum((text or "").count(c) for c in "#*$%&|<>"), dup, len(inside), failed


def test_quality_base_against_loops(spark):
    rng = np.random.default_rng(17)
    texts = [None, "", " \n\t ", "a", "a\n\na\n a\na", "x y z " * 40, "é\u2003ü #*$%&|<> " * 30, "\x85 b\x0bc\x0cd\re " * 20]
    for _ in range(30):
        lines = [" ".join(words(rng, int(rng.integers(0, 9)), 12)) for _ in range(int(rng.integers(1, 40)))]
        texts.append("\n".join(lines[int(k)] for k in rng.integers(0, len(lines), len(lines))))
    names = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed")
    df = docs_of(spark, texts).withColumnRenamed("n", "s")  # a column that clashes with a name used inside
    got = {r["doc_id"]: r for r in judge(df, []).collect()}
    for k, t in enumerate(texts):
        assert tuple(got[k][c] for c in names) == brute_quality(t), t
        assert got[k]["kept"] == (not got[k]["base_failed"])
    assert judge(spark.createDataFrame([], DOC), []).count() == 0


def test_a_rule_survives_one_miss_in_few_rows():
    rng = np.random.default_rng(18)
    n = 384
    bad = np.zeros(n, bool)
    bad[rng.choice(n, 57, replace=False)] = True
    x = {"f": np.where(bad, rng.uniform(5, 9, n), rng.uniform(1, 4.5, n)), "g": rng.uniform(0, 1, n)}
    x["f"][np.flatnonzero(~bad)[2]] = 8.0
    rules = fit_rules(x, bad)
    assert rules and rules[0][0].feature == "f"


def brute_pack(lengths, sizes):
    """Padding of the best way to put few pieces into bins of permitted sizes, by trying all."""
    best = [10**9]

    def go(k, bins):
        if k == len(lengths):
            best[0] = min(best[0], sum(min(s for s in sizes if s >= b) for b in bins))
            return
        for i in range(len(bins)):
            if bins[i] + lengths[k] <= max(sizes):
                go(k + 1, [*bins[:i], bins[i] + lengths[k], *bins[i + 1 :]])
        go(k + 1, [*bins, lengths[k]])

    go(0, [])
    return best[0]


def test_packing_against_every_way():
    rng = np.random.default_rng(16)
    worse = []
    for _ in range(40):
        lengths = rng.integers(1, 65, rng.integers(1, 7)).tolist()
        bins, size = pack(lengths, (16, 32, 64), 0)
        fill = collections.Counter()
        for b, n in zip(bins, lengths, strict=True):
            fill[b] += n
        assert all(fill[b] <= s and not any(t < s and t >= fill[b] for t in (16, 32, 64)) for b, s in enumerate(size))
        worse.append(sum(size) / brute_pack(lengths, (16, 32, 64)))
    assert max(worse) <= 1.5 and np.mean(worse) < 1.05


def test_toxicity_of_null_ids(spark):
    df = spark.createDataFrame([(None, "a b"), (1, "a b")], "doc_id long, text string")
    labels = spark.createDataFrame([], "doc_id long, toxic int")
    assert all(r["held_out"] is not None for r in score(df, learn(df, labels)).collect())


def brute_contamination(texts, items):
    cut = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
    out = []
    for t in texts:
        w, hit, ids = cut(t), set(), set()
        for i, item in items:
            p = cut(item)
            n = min(10, len(p))
            for k in range(len(p) - n + 1 if p else 0):
                for j in range(len(w) - n + 1):
                    if w[j : j + n] == p[k : k + n]:
                        hit |= set(range(j, j + n))
                        ids.add(str(i))
        out.append((len(w), len(hit), len(ids), hashlib.sha256(",".join(sorted(ids)).encode()).hexdigest(), bool(hit)))
    return out


@pytest.mark.parametrize("block_bytes", [1 << 20, 100])
def test_decontamination(spark, block_bytes):
    rng = np.random.default_rng(4)
    items = [(k, " ".join(words(rng, n, 60))) for k, n in enumerate((30, 12, 10, 4, 1, 25))] + [(9, None), (10, "--"), (11, "É à la-carte, menu")]
    texts = [" ".join(words(rng, 200, 60)) + f" {i}, " + (t or "").upper() for i, t in items] + [None, "", "é À LA carte! menu"]
    bench = spark.createDataFrame(items, "item_id long, text string")
    got = contamination(docs_of(spark, texts), bench, block_bytes=block_bytes).orderBy("doc_id").drop("doc_id").collect()
    assert [tuple(r) for r in got] == brute_contamination(texts, items)
    clean = drop_contaminated(docs_of(spark, texts), bench, block_bytes=block_bytes)
    assert clean.columns == ["doc_id", "text", "n"] and clean.count() == sum(not r["contaminated"] for r in got)
    assert search([b"abc"], pattern_tables([])) == [(1, 0, set())]


def test_warc_round_trip(spark, tmp_path):
    page = "<p>" + "same" * 50
    pages = spark.createDataFrame(
        [(5, "http://a/ \n", page), (3, None, page), (9, "http://c/", page), (4, "http://d/", "tiny"), (6, "http://e/", "tiny"), (7, "x", None), (None, "n", page), (3, "z", page)],
        "page_id long, url string, html string",
    )
    folder = f"file://{tmp_path}/w"
    manifest = write_warc(pages, folder, shard_bytes=900, roll_bytes=400)
    assert len(manifest) > 2 and not list(tmp_path.rglob("*.tmp"))
    got = sorted((repr(r["page_id"]), r["record_type"], r["payload_bytes"], r["refers_to"]) for r in read_warc(spark, folder).collect())
    want = [("3", "response", 203, None), ("3", "revisit", 203, 3), ("4", "response", 4, None), ("5", "revisit", 203, 3), ("6", "response", 4, None), ("7", "response", 0, None), ("9", "revisit", 203, 3), ("None", "response", 203, None)]
    assert got == sorted(want)
    again = write_warc(pages.repartition(3), f"file://{tmp_path}/v", shard_bytes=900, roll_bytes=400)
    assert again == manifest  # the same bytes, however the table is dealt
    raw = build_record(1, "http://a/", b"body", hashlib.sha256(b"body").hexdigest(), None)
    assert parse_record(raw)["payload"] == b"body"
    with pytest.raises(ValueError, match="digest"):
        parse_record(raw.replace(b"body", b"bodx"))
    assert read_warc(spark, folder).count() == 8
    write_warc(pages.limit(0), f"file://{tmp_path}/e")
    assert read_warc(spark, f"file://{tmp_path}/e").count() == 0


def test_urls(spark):
    urls = ["http://WWW.Example.com/en/1?q", "https://m.example.com/en/x", "http://example.com#f", "http://a.net/es/", "http://a.net/fr", "nothing", None, "http://planet/es/", "http://net/es/a"]
    pages = spark.createDataFrame(list(enumerate(urls)), "page_id long, url string")
    want = [("www.example.com/en/", "allow"), ("example.com/en/", "block"), ("com/", "allow"), ("net/es/", "block"), (None, "allow"), (None, "allow"), (None, "allow"), (None, "allow"), ("net/es/", "block")]
    for most in (1 << 30, 0):
        got = [(r["rule"], r["verdict"]) for r in judge_urls(pages, max_mapped_bytes=most).orderBy("page_id").collect()]
        assert got == want
    assert split_url("ftp://H:8/p?x://y") == ("h:8", "/p")
    assert {r["verdict"] for r in judge_urls(pages, []).collect()} == {"allow"}


def test_quality_statistics_and_rules(spark):
    rng = np.random.default_rng(5)
    good = [" ".join(words(rng, 80)) for _ in range(60)]
    junk = [" ".join(x + "###" for x in words(rng, 80)) for _ in range(40)]
    texts = [*good, *junk, None, "", "a b c a b c a b", "x\ny\n\nx\nx\n \n"]
    df = docs_of(spark, texts)
    labels = spark.createDataFrame([(k, int(k < 60)) for k in range(100)] + [(None, 1), (1, None)], "doc_id long, quality int")
    rules = learn_rules(df, labels)
    got = {r["doc_id"]: r for r in judge(df, rules).collect()}
    assert all(got[k]["kept"] == (k < 60) for k in range(100))
    assert (got[102]["n_words"], got[102]["n_repeat_words"], got[103]["n_dup_lines"]) == (8, 8, 2)
    assert got[100]["n_words"] == 0 and got[100]["base_failed"] and not got[100]["kept"]
    assert learn_rules(df, labels.limit(0)) == [] and fit_rules({"a": np.arange(4.0)}, np.zeros(4, bool)) == []


def test_line_templates(spark):
    line = "Copyright {} by the makers of this fine page"
    texts = [f"{'abcdef'[k] * 3} {'ghijkl'[k] * 4} tells of {'mnopqr'[k] * 5} here\n" + line.format(2000 + k) for k in range(6)] + [None, "", "a b", line.format(1)]
    out = {r["doc_id"]: r for r in dedup_lines(docs_of(spark, texts)).collect()}
    assert out[0]["n_dropped"] == 0 and [out[k]["n_dropped"] for k in range(1, 6)] == [1] * 5
    assert out[3]["text"] == texts[3].split("\n")[0] and out[6]["text"] == "" and out[8]["text"] == "a b"
    kept = drop_recurring_lines(docs_of(spark, texts))
    assert kept.columns == ["doc_id", "text", "n"] and sorted(r["doc_id"] for r in kept.collect()) == list(range(9))
    copies = docs_of(spark, [texts[0]] * 6)
    assert dedup_lines(copies).agg(F.sum("n_dropped")).first()[0] == 0


def test_packing(spark):
    rng = np.random.default_rng(6)
    lengths = [int(x) for x in rng.integers(1, 4097, 300)]
    bins, sizes = pack(lengths)
    used = collections.Counter()
    for b, n in zip(bins, lengths, strict=True):
        used[b] += n
    assert all(used[b] <= sizes[b] and sizes[b] in (512, 1024, 2048, 4096) for b in used)
    assert all(s == 512 or used[b] > s // 2 for b, s in enumerate(sizes))
    assert sum(lengths) / sum(sizes) > 0.95
    texts = ["hello  world\n\n next", "", None, "ü " * 5000]
    out = pack_documents(docs_of(spark, texts)).collect()
    ids = SegmentIds(VOCABULARY)
    for k, t in enumerate(texts):
        assert sum(r["n_tokens"] for r in out if r["doc_id"] == k) == len(ids.encode(t or "")) == len(ids.of(t))
    assert pack_documents(spark.createDataFrame([], DOC)).count() == 0


def test_toxicity_learns_from_the_training_fold(spark):
    rng = np.random.default_rng(7)
    texts = [" ".join([*words(rng, 40), *(["vile", "grumblor" + str(k % 9)] if k % 5 == 0 else [])]) for k in range(300)]
    df = docs_of(spark, [*texts, None, ""])
    labels = spark.createDataFrame([(k, int(k % 5 == 0)) for k in range(300)], "doc_id long, toxic int")
    got = {r["doc_id"]: r for r in score(df, learn(df, labels)).collect()}
    wrong = [k for k in range(300) if got[k]["held_out"] and got[k]["predicted"] != int(k % 5 == 0)]
    assert not wrong and got[300]["predicted"] == 0 and 0 <= got[301]["score"] <= 1
    assert all(r["predicted"] == 0 for r in score(df, learn(df, labels.limit(0))).collect())
    votes = np.array([[1, 1, 0], [1, 1, 0], [0, 0, 1], [0, 0, 1], [0, 0, 1]], np.float32)
    model = fit_label_model(votes, np.array([1, 1, 0, 0, 0]))
    assert (model.posterior(votes) > 0.5).tolist() == [True, True, False, False, False]
    assert model.correlation.shape == (3, 3)


def small_model(seed=5):
    """A model whose vocabulary is 300 ids and an end."""
    rng = np.random.default_rng(seed)
    classes = Classes.of(np.floor(rng.pareto(0.7, 301) * 3))
    follow = rng.standard_normal((ROWS, HEAD_IDS + CLUSTERS))
    model = AttentionModel.fresh(classes, follow - np.log(np.exp(follow).sum(1, keepdims=True)), seed)
    model.p["w"] = rng.standard_normal(model.p["w"].shape).astype(np.float32)
    return model


def test_language_model_base(spark):
    """The base score by brute force, with words of one NUL byte, for word tables of any size; the scores do not depend on it."""
    rng = np.random.default_rng(8)
    texts = [" ".join(words(rng, n, 40)) for n in (30, 50, 0, 80, 5)] * 5 + ["a b \x00", "a b", "A  B\t\x00 c", None, "", "\x85 \xa0 \u2003x", "z" * 9000]
    df = docs_of(spark, texts)
    held = {r["doc_id"]: r["h"] for r in df.select("doc_id", held_out(F.col("doc_id")).alias("h")).collect()}
    cut = lambda t: [*lowered(t).split(), None]
    count = collections.Counter(w for k, t in enumerate(texts) if not held[k] for w in cut(t))
    n, v = sum(count.values()), len(count)
    scores = []
    for head in (3, 10_000):
        got = {r["doc_id"]: r for r in score_documents(df, head=head).collect()}
        for k, t in enumerate(texts):
            w, r = cut(t), got[k]
            assert (r["held_out"], r["n_tokens"], r["n_known"], r["train_tokens"]) == (held[k], len(w), sum(count[x] > 0 for x in w), n)
            assert r["base_score"] == pytest.approx(sum(math.log10((count[x] + 0.1) / (n + 0.1 * (v + 1))) for x in w), abs=1e-9)
        scores.append([got[k]["score"] for k in range(len(texts))])
    assert scores[0] == pytest.approx(scores[1], rel=1e-4) and all(x < 0 for x in scores[0])
    assert scores[0][0] == pytest.approx(scores[0][5], rel=1e-6)


def test_language_model_is_a_distribution_and_windows_do_not_matter():
    model = small_model()
    rng = np.random.default_rng(6)
    last = rng.integers(0, 301, (2, WINDOW))
    z = model.encode(last, 0)["z"].reshape(-1, DIM)
    logits = model._logits(z, last.ravel())
    p = np.exp(logits - logits.max(-1, keepdims=True))
    p /= p.sum(-1, keepdims=True)
    assert np.allclose((p[:, model.classes.of_id] * np.exp(model.classes.within)).sum(1), 1, atol=1e-4)
    # texts one by one, together, and by plain loops over windows
    texts = [rng.integers(0, 300, n) for n in (1, 23, 24, 25, 49, 200)]
    ids, sizes = np.concatenate([np.append(t, 300) for t in texts]), np.array([len(t) + 1 for t in texts])
    together = model.log_probabilities(ids, sizes)
    for t, x in zip(texts, together, strict=True):
        t = np.append(t, 300)
        assert model.log_probabilities(t, np.array([len(t)]))[0] == pytest.approx(x, rel=1e-5)
        before, want = [301] * (CONTEXT + 1) + t[:-1].tolist(), 0.0
        for b in range(0, len(t), WINDOW - CONTEXT):
            window = np.array([(before[b : b + WINDOW] + [301] * WINDOW)[:WINDOW]])
            logits = model._logits(model.encode(window, 0)["z"][0], window[0])
            for k in range(b, min(b + WINDOW - CONTEXT, len(t))):
                row = logits[k - b + CONTEXT].astype(float)
                want += row[model.classes.of_id[t[k]]] - np.log(np.exp(row - row.max()).sum()) - row.max() + model.classes.within[t[k]]
        assert want == pytest.approx(x, rel=1e-4)
    # nothing later in a window changes what stands before it
    other = last.copy()
    other[:, 20:] = 7
    assert np.allclose(model.encode(last, 0)["z"][:, :20], model.encode(other, 0)["z"][:, :20], atol=1e-5)


def test_language_model_gradient():
    model = small_model()
    rng = np.random.default_rng(7)
    window = rng.integers(0, 301, (4, WINDOW + 1))
    _, g = model.step(window[:, :-1], window[:, 1:])
    for name in ("q", "k", "v", "o", "h", "g", "w", "pos"):
        at = tuple(int(rng.integers(n)) for n in model.p[name].shape)
        was, eps, losses = model.p[name][at], 2e-2, []
        for d in (eps, -eps):
            model.p[name][at] = was + d
            losses.append(model.step(window[:, :-1], window[:, 1:])[0])
        model.p[name][at] = was
        assert (losses[0] - losses[1]) / (2 * eps) == pytest.approx(float(g[name][at]), rel=0.1, abs=2e-4)


def test_language_model_learns_from_every_training_document(spark):
    """A text seen in training, in any partition, is likelier than by a model that did not see it; training lowers the loss."""
    rng = np.random.default_rng(9)
    train = [" ".join(words(rng, 400, 60)) for _ in range(6)]
    rows_of = docs_of(spark, train).repartition(3)
    counts = _counts(rows_of.select("text"))
    spelling = Spelling(MODEL_VOCABULARY)
    _, _, ids, sizes = spelling.texts([lowered(t) for t in train])
    plain = AttentionModel.fresh(*fit_counts(counts))
    learned = fit_model(rows_of.select("text"), counts)
    assert learned.log_probabilities(ids, sizes).sum() > plain.log_probabilities(ids, sizes).sum()
    uniform = AttentionModel.fresh(*fit_counts(_counts(rows_of.filter("doc_id < 0").select("text"))))
    assert plain.log_probabilities(ids, sizes).sum() > uniform.log_probabilities(ids, sizes).sum()
    own = Trainer(small_model())
    stream = rng.integers(0, 301, 64 * WINDOW + 1)
    own.learn(iter([stream]), stride=1)
    assert own.windows == 64 and own.met.sum() == 64 * WINDOW


def test_long_lines_recur_from_two_texts(spark):
    rng = np.random.default_rng(19)
    plain = lambda n: " ".join("".join("abcdefghij"[d] for d in rng.integers(0, 10, 7)) for _ in range(n))
    long, short, edge = plain(51), plain(20), plain(50)
    texts = [f"{plain(60)}\n{long}", f"{plain(9)}\n{long}\n{short}", f"{plain(9)}\n{short}\n{edge}", f"{plain(60)}\n{short}\n{edge}"]
    out = {r["doc_id"]: r for r in dedup_lines(docs_of(spark, texts)).collect()}
    assert [out[k]["n_dropped"] for k in range(4)] == [0, 1, 0, 0]
    assert out[1]["text"] == texts[1].replace(long + "\n", "")


@pytest.mark.parametrize("hot", [2000, 3])
def test_lines_of_mostly_variable_fields_share_a_template(spark, monkeypatch, hot):
    monkeypatch.setattr("motifclust.llm.line_templates.HOT_TEXTS", hot)
    log = "2024-01-{0} 10:0{0} 10.0.0.{0} GET page {0}00 {0}ms"
    texts = [f"{'abcdef'[k] * 3} {'ghijkl'[k] * 4} tells of {'mnopqr'[k] * 5} here\n{log.format(k + 1)}\n{k} 1{k} 2{k} 3{k} 4{k} 5{k}" for k in range(6)]
    out = {r["doc_id"]: r for r in dedup_lines(docs_of(spark, texts)).collect()}
    assert [out[k]["n_dropped"] for k in range(6)] == [0, 1, 1, 1, 1, 1]
    assert all(out[k]["text"].split("\n") == texts[k].split("\n")[::2] for k in range(1, 6))  # rows of numbers only stay
