"""Each operator against brute force, and on nulls, empty and long texts, ties, repeated rows, empty tables and extra columns."""

import collections
import itertools
import random
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from conftest import DATA
from rankscope.llm import decontamination, embedding_dedup, entries, html_text, language_id, minhash, pieces, substring_dedup, token_counts, tool_calls, url_filter
from rankscope.llm.common import WordIds, components, windows

FORM = "doc_id long, text string, lang string, source string, n_chars long"


def docs_of(spark, rows):
    return spark.createDataFrame([(i, t, "en", "s", None if t is None else len(t)) for i, t in rows], FORM)


def words(r, n, kinds=4000):
    return [f"w{r.randrange(kinds)}" for _ in range(n)]


def table(spark, name):
    return spark.read.parquet(f"{DATA}/{name}.parquet")


# shared


def test_windows_tell_runs_apart():
    ids = WordIds()
    a = np.array([ids[w] for w in b"a b c d a b c d e".split()], np.uint64)
    for k in (1, 2, 3, 4, 5, 7, 9):
        h = windows(a, k)
        runs = [tuple(a[i : i + k]) for i in range(len(a) - k + 1)]
        assert len(h) == len(runs) and len(set(h.tolist())) == len(set(runs))
    assert len(windows(a, 10)) == 0


def test_components(spark):
    r = random.Random(1)
    edges = [(r.randrange(60), r.randrange(60)) for _ in range(35)] + [(100 + i, 101 + i) for i in range(30)] + [(7, 7), (None, 3)]
    got = {x.node: x.component for x in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    up = {}

    def root(x):
        while up.setdefault(x, x) != x:
            x = up[x]
        return x

    for a, b in edges:
        if a is not None and a != b:
            x, y = sorted((root(a), root(b)))
            up[y] = x
    assert got == {x: root(x) for x in up}
    assert components(spark.createDataFrame([], "a long, b long")).count() == 0


# 1


CALLS = "conv_id long, turn long, call_id string, name string, arguments string, after array<string>"
RESULTS = "conv_id long, turn long, call_id string, content string"


def test_tool_calls(spark):
    schemas = {"add": {"x": ("integer", True), "y": ("number", False)}, "say": {"text": ("string", True)}, "go": {}}
    calls = [
        (1, 1, "a", "add", '{"y": 1.5, "x": 1}', []), (1, 2, "b", "say", '{"text": "h\\"i"}', ["a"]), (1, 3, "c", "say", '{"text": 3}', ["b", "a"]), (1, 4, "d", "add", "{oops", ["gone"]),
        (1, 5, "e", "go", "{}", ["f"]), (1, 6, "f", "go", "{}", ["e"]), (1, 7, "g", "go", "{}", ["e"]), (1, 9, "a", "say", "{}", []), (2, 1, "a", "add", '{"x": 2, "z": 1}', None), (None, 1, "q", "go", "{}", []), (2, 2, "n", None, None, []),
    ]
    results = [(1, 2, "a", "2"), (1, 9, "a", "late"), (1, 4, "zz", "lost"), (1, 5, "b", None), (3, 1, None, "x")]
    got = {(r.conv_id, r.call_id): r for r in tool_calls.link(spark.createDataFrame(calls, CALLS).withColumn("level", F.lit("x")), spark.createDataFrame(results, RESULTS), schemas).collect()}
    assert len(got) == 10
    assert [got[1, c].status for c in "abcdefg"] == ["linked", "linked", "invalid", "invalid", "cycle", "cycle", "cycle"]
    assert [got[1, c].level for c in "abcdefg"] == [0, 1, 2, 0, None, None, None]
    assert got[1, "zz"].status == "orphan" and got[2, "a"].status == "invalid" and got[2, "n"].status == "invalid"
    assert got[1, "a"].json == '{"arguments":{"x":1,"y":1.5},"id":"a","level":0,"name":"add","result":"2"}'
    assert got[1, "b"].json == '{"arguments":{"text":"h\\"i"},"id":"b","level":1,"name":"say","result":null}'
    assert got[1, "d"].json.startswith('{"arguments":"{oops"')
    empty = tool_calls.link(spark.createDataFrame([], CALLS), spark.createDataFrame([], RESULTS), schemas)
    assert empty.count() == 0


def test_tool_calls_behind_a_longer_cycle(spark):
    ring = {"a": ["b", "c", "d"], "b": ["c"], "c": ["d"], "d": ["b"], "e": ["b", "c", "d", "x"], "x": [], "y": ["x"], "z": ["x", "y"], "f": ["f", "x"]}
    rows = [(conv, turn(i), c, "go", "{}", ring[c]) for conv, turn in ((1, lambda i: i), (2, lambda i: 20 - i), (3, lambda i: None), (4, lambda i: 0)) for i, c in enumerate(ring)]
    got = tool_calls.link(spark.createDataFrame(rows, CALLS), spark.createDataFrame([], RESULTS), {"go": {}}).collect()
    assert len(got) == len(rows)
    assert {(r.call_id, r.level, r.status) for r in got} == {(c, None, "cycle") for c in "abcdef"} | {("x", 0, "unanswered"), ("y", 1, "unanswered"), ("z", 2, "unanswered")}


def test_tool_calls_in_messages(spark):
    rows = [(1, 0, "user", "hi"), (1, 1, "assistant", '{"tool_calls": [{"id": "a", "name": "go", "arguments": "{}"}, {"id": "b", "name": "go", "arguments": "{}", "after": ["a"]}]}'), (1, 2, "tool", '{"tool_call_id": "a", "content": "ok"}'), (1, None, None, None)]
    calls, results = tool_calls.from_messages(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string"))
    got = {r.call_id: (r.level, r.status) for r in tool_calls.link(calls, results, {"go": {}}).collect()}
    assert got == {"a": (0, "linked"), "b": (1, "unanswered")}


# 2


TEXTS = ["  a  b ", "a\nb", "", " ", "ﬁ Å é", "a\tb", "▁x", "日本 語𠮷", "e\u0301", "a\u0000b", "<s> </s> <0x0A>", "x\u3000y", "   ", "aaaaaaa aaaa aaaaaaaaaaaaaaaaaaaaaaa", "hello world's", "x" * 3000, "\u200f\U0001f600 ok"]


def test_pieces_equal_the_library():
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=pieces.GIVEN)
    machine = pieces.load(pieces.GIVEN)
    encoder = pieces.Encoder(machine)
    r = random.Random(2)
    texts = [*TEXTS, *["".join(r.choice("ab thein.,\n1éß") for _ in range(r.randrange(80))) for _ in range(400)]]
    for t in texts:
        ids = encoder.encode(t).tolist()
        assert ids == sp.encode(t), t
        assert pieces.decode(machine, ids) == t.replace("▁", " ")
    whole = pieces.Encoder(machine).encode_all(texts)
    assert [x.tolist() for x in whole[0]] == sp.encode(texts) and all(whole[1])
    long = [" ".join(texts), "x" * 5000, "ab " * 3000, "  " * 900 + "é" * 700]
    assert [x.tolist() for x in pieces.Encoder(machine).encode_all(long)[0]] == sp.encode(long)


def hand_made(kind, pieces_of, squeeze, prefix, byte_fallback):
    """A small model file with the public normaliser rules; nothing is trained."""
    import sentencepiece
    from sentencepiece import sentencepiece_model_pb2 as pb

    model = pb.ModelProto.FromString(sentencepiece.SentencePieceNormalizer(rule_name="nmt_nfkc").serialized_model_proto())
    del model.pieces[:]
    rows = [("<unk>", 0.0, 2), ("<s>", 0.0, 3), ("</s>", 0.0, 3), *([(f"<0x{b:02X}>", 0.0, 6) for b in range(256)] if byte_fallback else []), *((t, s, 1) for t, s in pieces_of)]
    for t, s, k in rows:
        model.pieces.add(piece=t, score=s, type=k)
    model.trainer_spec.model_type, model.trainer_spec.byte_fallback, model.trainer_spec.vocab_size = kind, byte_fallback, len(rows)
    model.normalizer_spec.remove_extra_whitespaces, model.normalizer_spec.add_dummy_prefix, model.normalizer_spec.escape_whitespaces = squeeze, prefix, True
    return model


@pytest.mark.parametrize(("kind", "squeeze", "prefix", "byte_fallback"), [(1, True, True, False), (1, False, True, True), (2, True, False, True), (2, True, True, False)])
def test_pieces_of_other_models_equal_the_library(kind, squeeze, prefix, byte_fallback):
    import sentencepiece

    r = random.Random(kind)
    letters = list("abcdefilmno▁é1")
    words_of = sorted({"".join(r.choice(letters[:-1]) for _ in range(r.randrange(2, 6))) for _ in range(250)} | {"▁" + "".join(r.choice(letters[:10]) for _ in range(2)) for _ in range(60)})
    words_of = [w for w in words_of if "▁" not in w[1:]]
    for w in list(words_of) if kind == 2 else []:  # merges need their parts
        words_of += [w[:k] for k in range(2, len(w))]
    words_of = list(dict.fromkeys(words_of))
    r.shuffle(words_of)
    scored = [(w, -float(i)) for i, w in enumerate(words_of)] + [(c, -1000.0 - i) for i, c in enumerate(letters)] if kind == 2 else [(w, -r.randrange(40, 400) / 16) for w in [*words_of, *letters]]
    model = hand_made(kind, scored, squeeze, prefix, byte_fallback)
    sp, machine = sentencepiece.SentencePieceProcessor(model_proto=model.SerializeToString()), pieces.compiled(model)
    texts = [*TEXTS, *["".join(r.choice("abcdefilmnoé1  ﬁÅ²zq") for _ in range(r.randrange(60))) for _ in range(300)]]
    for t in texts:
        assert machine.normal(t) == sp.normalize(t), t
    assert [x.tolist() for x in pieces.Encoder(machine).encode_all(texts)[0]] == sp.encode(texts)
    long = ["abc defil " * 100 + "é" * 400 + "qzq" * 200]
    assert [x.tolist() for x in pieces.Encoder(machine).encode_all(long)[0]] == sp.encode(long)


def test_unigram_path_is_the_shortest():
    machine = pieces.Machine([("<unk>", 0, "unknown"), ("a", -1.0, "normal"), ("b", -1.2, "normal"), ("ab", -1.5, "normal"), ("aab", -3.4, "normal"), ("▁", -0.5, "normal")], pieces.UNIGRAM, {"AB": "ab"})
    one = lambda t: machine.paths([t], pieces.Table())[0].tolist()
    assert [machine.texts[i] for i in one(machine.normal("aAB"))] == ["▁", "a", "ab"]
    r = random.Random(4)
    for _ in range(50):
        t = "".join(r.choice("ab") for _ in range(7))
        cuts = [[t[i:j] for i, j in itertools.pairwise((0, *c, 7))] for n in range(7) for c in itertools.combinations(range(1, 7), n)]
        best = min(sum(-machine.scores[machine.arcs[p]] for p in c) for c in cuts if all(p in machine.arcs for p in c))
        assert sum(-machine.scores[i] for i in one(t)) == pytest.approx(best)
        assert machine.long_path(t, pieces.Table()).tolist() == one(t)


def test_pieces_table(spark):
    df = docs_of(spark, [(1, "ab c"), (1, "ab c"), (2, None), (None, ""), (3, "é " * 20_000)]).withColumns({"ids": F.lit(0), "n_tokens": F.lit("x")})
    rows = pieces.encoded(df, pieces.GIVEN).collect()
    by = collections.defaultdict(list)
    for r in rows:
        by[r.doc_id].append(r)
    assert len(rows) == 5 and len(by[1]) == 2 and all(r.round_trip for r in by[1] + by[3])
    assert by[2][0].ids is None and by[2][0].n_tokens == 0 and by[None][0].ids == []
    back = {r.doc_id: r.text for r in pieces.decoded(pieces.encoded(df, pieces.GIVEN), pieces.GIVEN).collect()}
    assert back[1] == "ab c" and back[2] is None
    assert pieces.encoded(df.limit(0), pieces.GIVEN).count() == 0


# 3


def test_language_held_out(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    got = {r.doc_id: r for r in entries.op3(spark, "/root/testdata/sf0.01").collect()}
    lang = {r.doc_id: r.lang for r in docs.collect()}
    held = [i for i in lang if zlib.crc32(str(i).encode()) % 3 == 1]
    assert all(got[i].held_out == (zlib.crc32(str(i).encode()) % 3 == 1) for i in lang)
    assert sum(got[i].lang_pred == lang[i] for i in held) >= 0.98 * len(held)
    assert all(0 <= r.score <= 1 for r in got.values())
    assert sum(r.rejected for r in got.values()) <= 0.002 * len(got)


def test_language_edges(spark):
    rows = [(1, "the cat and the dog went to the house and then the garden " * 5, "en"), (2, "der hund und die katze sind in das haus gegangen und dann " * 5, "de"), (3, None, "en"), (4, "", None), (5, "12 ++ 34", None), (None, "the dog", None), (6, "the dog", None), (6, "the dog", None)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string").withColumn("score", F.lit(1))
    model = language_id.fit(df)
    got = {r.doc_id: r for r in language_id.identify(df, model).collect()}
    assert [got[i].lang_pred for i in (1, 2, 3, 4, 5, 6)] == ["en", "de", "und", "und", "und", "en"]
    assert got[3].rejected and got[5].rejected
    kept = language_id.accepted(df, model)
    assert kept.columns == df.columns and kept.where("doc_id in (3, 4, 5)").count() == 0
    one = language_id.identify(spark.createDataFrame([(1, "a")], "doc_id long, text string"), model).collect()
    assert one[0].lang_pred in model.languages  # a single letter is shorter than any context
    none = language_id.fit(df.limit(0))
    assert {r.lang_pred for r in language_id.identify(df, none).collect()} == {"und"}


def test_languages_of_few_or_long_texts_are_learned(spark):
    rows = [(i, f"the cat and the dog number {i} went to the house " * 20, "en") for i in range(200)] + [(500, "der hund und die katze gehen in das haus " * 2000, "de"), (501, "ett litet hus vid sjön med en röd dörr och en båt", "sv")]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    model = language_id.fit(df, 3000)
    assert model.languages == ["de", "en", "sv"] and model.sharpness > 0
    with pytest.raises(ValueError, match="values of lang"):
        language_id.fit(spark.range(300).select(F.lit("some text").alias("text"), F.col("id").cast("string").alias("lang")))


def test_probabilities_of_a_context_sum_to_one():
    """All symbols after a context; those never seen share what is left at the floor."""
    model = language_id.train({"x": ["abc abd bcd abcabc ba cab dab"]})

    def after(run):
        return float(np.exp(model.symbols(*language_id.stream([run]))[-2, 0]))  # of the last letter, the end mark standing behind it

    for run in ("ab", "ca", "b", "dabc"):
        total = sum(after(run + c) for c in "abcd") + float(np.exp(model.symbols(*language_id.stream([run]))[-1, 0]))
        unseen = after(run + "q")
        assert total < 1 and total + 1000 * unseen == pytest.approx(1, abs=0.01)


def test_model_prefers_its_own_words():
    model = language_id.train({"x": ["abc abd bcd abcabc"], "y": ["xyz zyx"]})
    text, place = language_id.stream(["ab"])
    logs, n = model.score(["ab", "zz", "q"])
    assert n.tolist() == [3, 3, 2] and (logs < 0).all()
    assert language_id.entropy(model, "abc abd").argmin() == 0 and language_id.entropy(model, "xyz").argmin() == 1


# 4


def test_vectors_against_brute_force(spark):
    r = np.random.default_rng(3)
    rows = []
    for i in range(260):
        if i % 3 and rows:
            base = np.array(rows[r.integers(len(rows))][1])
            v = base + r.normal(0, 0.03, 8) if i % 5 else base
        else:
            v = r.normal(0, 1, 8)
        rows.append((i, [float(x) for x in v], int(r.integers(2))))
    rows += [(300, None, 1), (301, [], 1), (302, [0.0] * 8, 1), (303, [float("nan")] * 8, 1), (304, [None] * 8, 1), (305, rows[0][1], None), (None, rows[0][1], 1), (306, [2 * x for x in rows[4][1]], rows[4][2]), (307, rows[0][1][:3], rows[0][2]), (308, [1e200] * 8, 0), (309, [1e200] * 8, 0)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int").withColumn("component", F.lit(1))
    good = {i: (np.array(v) / np.abs(v).max(), k) for i, v, k in rows if i is not None and k is not None and v and None not in v and np.isfinite(v).all() and np.any(v)}
    n, up = collections.Counter(), {i: i for i, *_ in rows if i is not None}

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    for (i, (a, k)), (j, (b, m)) in itertools.combinations(good.items(), 2):
        if k == m and len(a) == len(b) and a @ b / np.sqrt((a @ a) * (b @ b)) >= 0.98:
            n[i] += 1
            n[j] += 1
            x, y = sorted((root(i), root(j)))
            up[y] = x
    got = embedding_dedup.near_duplicates(df).collect()
    assert len(got) == len(rows)
    assert {x.vec_id: (x.n_links, x.component_id, x.kept) for x in got if x.vec_id is not None} == {i: (n[i], root(i), root(i) == i) for i in up}
    assert max(n.values()) > 3
    assert embedding_dedup.near_duplicates(df.limit(0)).count() == 0


def test_vector_sequences_meet_all_pairs():
    r = np.random.default_rng(1)
    p = r.normal(0, 0.3, (300, 4))
    p = p[np.lexsort([p[:, 1], np.floor(p[:, 0] / 0.2)])]
    met = set()
    x = np.arange(300)
    embedding_dedup.join_sequences(p, p, x, x, 0.2, lambda a, b: met.update((min(i, j), max(i, j)) for i in a.tolist() for j in b.tolist()))
    near = {(i, j) for i in range(300) for j in range(i + 1, 300) if ((p[i] - p[j]) ** 2).sum() <= 0.04}
    assert near <= met and len(met) < 300 * 300 // 2


# 5


def test_urls(spark):
    urls = [
        "https://WWW.Example.ORG/es/a?x#y", "http://a.example.org/en/12", "http://example.org/en/2", "http://x.com/fr/1", "http://x.com/de/1", "http://notcom/fr/", "http://casino-win.example.net/en/4", "http://library.example.net/en/4",
        None, "", "no scheme", "x://h://p?q", "http://com?x=/fr/", "HTTP://ÉCOLE.net#f", "http://h\n.net/p\nq?z",
    ]
    df = spark.createDataFrame([(i, u) for i, u in enumerate(urls)], "page_id long, url string").withColumn("host", F.lit("other"))
    got = {r.page_id: r for r in url_filter.judge(df).collect()}
    assert [(r.rule, r.verdict) for r in (got[i] for i in range(5))] == [("example.org/es/", "block"), ("example.org/en/1", "block"), ("org/", "allow"), ("com/fr/", "allow"), ("com/de/", "block")]
    assert got[5].rule is None and got[6].rule is None and got[6].verdict == "block" and got[7].verdict == "allow"
    for i, u in enumerate(urls):
        assert (got[i].host, got[i].path) == url_filter.split_url(u or "")
    assert (got[0].host, got[0].path) == ("www.example.org", "/es/a") and got[13].host == "Ècole.net".replace("È", "É")
    assert all((got[i].host, got[i].path) == ("", "") for i in (8, 9, 10))
    assert (got[11].host, got[11].path) == ("h:", "//p")
    w, b = url_filter.fit(url_filter.labelled_urls())
    assert got[7].p_block == pytest.approx(url_filter.chance(w, b, got[7].host, got[7].path))
    assert url_filter.judge(df.limit(0)).collect() == []


def test_url_model_on_hosts_it_has_not_seen(spark):
    rows = url_filter.labelled_urls()
    hosts = [url_filter.split_url(u)[0] for u, _ in rows]
    assert len(set(hosts)) == len(hosts)
    learned, held = [x for i, x in enumerate(rows) if i % 3], [x for i, x in enumerate(rows) if not i % 3]
    w, b = url_filter.fit(learned)
    said = [(url_filter.chance(w, b, *url_filter.split_url(u)) >= 0.5, bool(y)) for u, y in held]
    assert sum(p == y for p, y in said) >= 0.95 * len(held)
    assert sum(p for p, y in said if y) >= 0.9 * sum(y for _, y in said) and sum(p for p, y in said if not y) <= 0.05 * len(held)
    pages = spark.read.parquet("/root/testdata/sf0.01/pages.parquet").select(url_filter.host_of(F.col("url"))).distinct().collect()
    common = {"www", "blog", "m", "com", "net", "org"}
    assert not {x for h in hosts for x in h.split(".")} & {x for (h,) in pages for x in h.split(".")} - common


URL_SQL = r"""
WITH split AS (
    SELECT page_id, CASE WHEN contains(url, '://') THEN substr(url, strpos(url, '://') + 3) ELSE '' END AS rest FROM pages
), parts AS (
    SELECT page_id, translate(regexp_extract(rest, '^[^/?#]*'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
           regexp_extract(substr(rest, len(regexp_extract(rest, '^[^/?#]*')) + 1), '^[^?#]*') AS path FROM split
), rules(h, p, v) AS (VALUES ('org', '/', 'allow'), ('example.org', '/es/', 'block'), ('example.org', '/en/1', 'block'), ('com', '/fr/', 'allow'), ('com', '/de/', 'block'))
SELECT page_id, host, path, (SELECT h || p FROM rules WHERE (host = h OR ends_with(host, '.' || h)) AND starts_with(path, p) ORDER BY len(h || p) DESC LIMIT 1) AS rule,
       (SELECT v FROM rules WHERE (host = h OR ends_with(host, '.' || h)) AND starts_with(path, p) ORDER BY len(h || p) DESC LIMIT 1) AS said
FROM parts
"""


def test_url_parts_and_rules_as_sql_has_them(spark):
    import duckdb

    folder = "/root/testdata/sf0.01"
    con = duckdb.connect()
    con.sql(f"create view pages as select page_id, coalesce(url, '') as url from '{folder}/pages.parquet'")
    want = {r[0]: r[1:] for r in con.sql(URL_SQL).fetchall()}
    w, b = url_filter.fit(url_filter.labelled_urls())
    got = entries.op5(spark, folder).collect()
    assert len(got) == len(want)
    for r in got:
        host, path, rule, said = want[r.page_id]
        assert (r.host, r.path, r.rule) == (host, path, rule)
        assert r.verdict == (said or ("block" if url_filter.chance(w, b, host, path) >= 0.5 else "allow"))


# 6


def brute_decontamination(docs, items):
    ids, out = WordIds(), {}
    for d, t in docs:
        a = decontamination.words_of((t or "").encode(), ids)
        for item, text in items:
            b = decontamination.words_of((text or "").encode(), ids)
            if not len(a) or not len(b):
                continue
            best = max(decontamination.weighted(decontamination.shingles(a[s : s + len(b)]), decontamination.shingles(b)) for s in range(max(1, len(a) - len(b) + 1)))
            if best >= 0.8:
                out[d, item] = round(best, 9)
    return out


def test_decontamination_against_brute_force(spark):
    r = random.Random(7)
    items = [(i, " ".join(words(r, n))) for i, n in enumerate([3, 6, 15, 25, 40, 40])] + [(50, None), (51, "  ")]
    docs = []
    for i in range(60):
        body = words(r, r.randrange(30, 150))
        item = r.choice(items[:6])[1].split()
        if i % 3:
            for _ in range(i % 4):
                item[r.randrange(len(item))] = "changed"
            at = r.randrange(len(body))
            body[at:at] = [w.upper() + "," for w in item]
        docs.append((i, " ".join(body)))
    docs += [(100, None), (101, ""), (102, items[4][1]), (103, " ".join(items[4][1].split()[:37]))]
    bench = spark.createDataFrame(items, "item_id long, text string")
    got = decontamination.contaminated(docs_of(spark, docs), bench)
    assert {(x.doc_id, x.item_id): round(x.similarity, 9) for x in got.collect()} == brute_decontamination(docs, items)
    left = decontamination.without_contaminated(docs_of(spark, docs), bench)
    assert {x.doc_id for x in left.collect()} == {d for d, _ in docs} - {x.doc_id for x in got.collect()}
    assert decontamination.contaminated(docs_of(spark, docs), bench.limit(0)).count() == 0
    assert decontamination.contaminated(docs_of(spark, []), bench).count() == 0


def test_decontamination_of_items_under_five_words(spark):
    r = random.Random(8)
    items = [(n, " ".join(f"item{n}x{i}" for i in range(n))) for n in (1, 2, 3, 4)] + [(9, " ".join(words(r, 20))), (10, "item2x0 item2x1")]
    docs = []
    for i, text in items:
        body = words(r, 60)
        docs += [(10 * i, " ".join([*body[:30], text.upper() + ",", *body[30:], text])), (10 * i + 1, text), (10 * i + 2, f"go {text}"), (10 * i + 3, " ".join([*body[:10], items[4][1], text]))]
    docs += [(200, "item4x0 item4x1 item4x2"), (201, " ".join(["item4x0 item4x1 item4x2 changed", *words(r, 30)])), (202, "item3x1"), (203, " ".join(words(r, 40)))]
    bench = spark.createDataFrame(items, "item_id long, text string")
    got = decontamination.contaminated(docs_of(spark, docs), bench).collect()
    want = brute_decontamination(docs, items)
    assert {(x.doc_id, x.item_id): round(x.similarity, 9) for x in got} == want
    assert {(10 * n, n) for n in (1, 2, 3, 4)} <= set(want) and not {d for d, _ in want} & {200, 201, 202, 203}
    assert {(x.item_id, x.start, x.n_words) for x in got if x.doc_id in (10, 20, 30, 40)} == {(1, 30, 1), (2, 30, 2), (10, 30, 2), (3, 30, 3), (4, 30, 4)}
    left = decontamination.without_contaminated(docs_of(spark, docs), bench)
    assert {x.doc_id for x in left.collect()} == {200, 201, 202, 203}


def test_hamming_search_finds_all_within_radius():
    r = random.Random(1)
    ids = WordIds()
    index = decontamination.Index([(i, " ".join(words(r, 20))) for i in range(40)], ids)
    for _ in range(300):
        at = r.randrange(40)
        f = index.items[20][at][2]
        for bit in r.sample(range(64), r.randrange(decontamination.RADIUS + 1)):
            f ^= 1 << bit
        assert index.near(20, f) == {k for k in range(40) if (index.items[20][k][2] ^ f).bit_count() <= decontamination.RADIUS}


# 7


def brute_near(docs, k, percent):
    sets, up = {}, {d: d for d, _ in docs}

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    for d, t in docs:
        w = (t or "").encode().lower().split()
        sets[d] = {tuple(w[i : i + k]) for i in range(max(1, len(w) - k + 1))} if w else set()
    for a, b in itertools.combinations(sets, 2):
        if sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= percent * len(sets[a] | sets[b]):
            x, y = sorted((root(a), root(b)))
            up[y] = x
    return {d: (len(sets[d]), root(d), root(d) == d) for d in sets}


def near_docs(r, n):
    """One group of near copies with links close to the limit, small groups, and loners."""
    base, out = words(r, 120), []
    for i in range(n):
        t = list(base) if i % 2 else words(r, r.randrange(2, 90))
        for _ in range(r.randrange(6) if i % 2 else 0):
            t[r.randrange(len(t))] = f"e{r.randrange(50)}"
        out.append((i, " ".join(t)))
    out += [(n + i, out[r.randrange(n)][1].upper()) for i in range(20)]
    return [*out, (9001, None), (9002, ""), (9003, " \t\n"), (9004, "one"), (9005, "ONE"), (9006, "\u00a0nb\u00a0sp")]


@pytest.mark.parametrize("k", [4, 5])
def test_near_duplicates_against_brute_force(spark, monkeypatch, k):
    monkeypatch.setattr(minhash, "BLOCK", 16)  # many blocks of one group
    docs = near_docs(random.Random(k), 160)
    df = docs_of(spark, docs).withColumn("rep", F.lit("x"))
    got = {r.doc_id: (r.n_shingles, r.component_id, r.kept) for r in minhash.near_duplicates(df, k).collect()}
    assert got == brute_near(docs, k, 80)
    left = {r.doc_id for r in minhash.one_of_each(df, k).collect()}
    assert left == {d for d, x in got.items() if x[2]}


def test_near_duplicates_edges(spark):
    df = docs_of(spark, [(1, "a b c d e f"), (1, "a b c d e f"), (None, "a b c d e f"), (2, "a b c d e f"), (3, None)])
    got = minhash.near_duplicates(df).collect()
    assert len(got) == 5 and {r.component_id for r in got if r.doc_id in (1, 2)} == {1}
    assert [r.kept for r in got if r.doc_id is None] == [None]
    assert sorted(str(r.doc_id) for r in minhash.one_of_each(df).collect()) == ["1", "3", "None"]
    assert minhash.near_duplicates(df.limit(0)).count() == 0


def test_near_duplicates_of_texts_that_share_an_id(spark):
    r = random.Random(3)
    a, b = words(r, 60), words(r, 60)
    df = docs_of(spark, [(1, " ".join(a)), (1, " ".join(b)), (7, " ".join([*a[:-1], "x"])), (8, " ".join([*b[:-1], "x"])), (9, " ".join(words(r, 100_000)))])
    got = {(x.doc_id, x.n_shingles): x.component_id for x in minhash.near_duplicates(df, 4).collect()}
    assert got[7, 57] == 1 and got[8, 57] == 1 and got[9, max(n for d, n in got if d == 9)] == 9


def test_estimates_follow_similarity():
    r = np.random.default_rng(2)
    turn, factor = minhash.constants()
    for share in (0.5, 0.8, 0.95):
        a = r.integers(0, 1 << 63, 2000).astype(np.uint64)
        n = int(2 * share / (1 + share) * 2000)
        b = np.concatenate([a[:n], r.integers(0, 1 << 63, 2000 - n).astype(np.uint64)])
        sig = [np.frombuffer(minhash.packed(minhash.minima(s, turn, factor)), np.uint8)[None] for s in (a, b)]
        assert minhash.estimates(*sig)[0, 0] == pytest.approx(share, abs=0.13)


# 8


def test_html():
    page = "<head><title>t</title><script>if (a < b) '</p>'</script></head><p>one <b>two<p>three&amp;<!-- no --><ul><li>a<li>b<ol><li>x<li>y</ol></ul>"
    assert html_text.visible(page) == "one two\n\nthree&\n\n- a\n- b\n  1. x\n  2. y"
    table = "<table><tr><td>one<td>22<td>z<tr><th>three<td>4</table>after"
    assert html_text.visible(table) == "one    22  z\nthree  4\n\nafter"
    hidden = '<div hidden>x</div><span style="display : none">y</span><i aria-hidden="true">z</i>w<template>v</template><pre> k\n  l</pre>'
    assert html_text.visible(hidden) == "zw\n\n k\n  l"
    assert html_text.visible("a<br>b<img alt='pic'><a href=x>c</a></i></div>d &lt;e") == "a\nbpiccd <e"
    assert html_text.visible("<div>" * 3000 + "deep") == "deep"
    assert html_text.visible("1 < 2 <") == "1 < 2 <"
    assert html_text.visible("<p title='a>b'>q") == "q"


@pytest.mark.parametrize(("page", "text"), [
    ("<head><title>t</title><a>x<p>y", "x\n\ny"),
    ("<head><meta x>text<p>y", "text\n\ny"),
    ("<svg><title>no</title><text>seen</text><path d='x'/><text>too</text></svg>after<svg/>b", "seentooafterb"),
    ("<math><mi>x</mi></math>", "x"),
    ("<dialog open>d</dialog><dialog>e</dialog>f", "d\nf"),
    ("<select><option>a<option selected>b<option>c</select>x<noscript>n</noscript>", "b xn"),
    ("<select multiple><option>a<option>b</select>", "a b"),
    ("<ol start=5><li>a<li value=9>b<li>c</ol><ol reversed><li>x<li>y</ol><ol type=a><li>p</ol><ol type=I start=4><li>q</ol>", "5. a\n9. b\n10. c\n\n2. x\n1. y\n\na. p\n\nIV. q"),
    ("<table><tr><td colspan=2>wide cell<td>c<tr><td>a<td>b<td>d</table>", "wide cell  c\na  b       d"),
    ("<table><tr><td rowspan=2>r<td>x<tr><td>y</table>", "r  x\n   y"),
    ("<style>.gone{display:none} #k{visibility:hidden} p.z,.q{display:none} @media print{p{display:none}}</style><p class='a gone'>x</p><p id=k>h<b style='visibility:visible'>v</b></p><p class=q>n</p><p>s</p>", "v\n\ns"),
    ("<form><input type=hidden value=x><input type=submit value=Go><button>B</button></form>", "Go B"),
    ("<table><tr><td>" + "x" * 4001 + "<td>b<tr><td>a<td>c</table>", "x" * 4001 + "  b\na  c"),
    ("<div>" * 5000 + "<ul><li>x<li>y", "- x\n- y"),
    ("<span>" * 5000 + "<p>q" + "</span>" * 3000, "q"),
    ("<table>" * 600 + "<tr><td>deep", "deep"),
])
def test_html_shows_what_a_reader_sees(page, text):
    assert html_text.visible(page) == text


def words_shown(source):
    """Words of a page by the standard library's tokenizer and plain rules, in no order."""
    from html.parser import HTMLParser

    class Reader(HTMLParser):
        def __init__(self):
            super().__init__(convert_charrefs=True)
            self.open, self.words = [], collections.Counter()

        def handle_starttag(self, tag, attrs):
            own = dict(attrs)
            if tag == "img":
                self.words.update((own.get("alt") or "").split())
            if tag in html_text.VOID:
                return
            gone = tag in html_text.UNSEEN or "hidden" in own or "display:none" in (own.get("style") or "").replace(" ", "")
            self.open.append((tag, gone))

        def handle_endtag(self, tag):
            at = max((i for i, (t, _) in enumerate(self.open) if t == tag), default=None)
            if at is not None:
                del self.open[at:]

        def handle_data(self, data):
            if not any(gone for _, gone in self.open):
                self.words.update(data.replace("\xa0", " ").split())

    r = Reader()
    r.feed(source)
    r.close()
    return r.words


def test_html_against_another_reader(spark):
    """Every page: the same words, but for those that only marks, or a word cut by a tag, tell apart."""
    pages = spark.read.parquet("/root/testdata/sf0.01/pages.parquet").select("page_id", "html").collect()
    got = {r.page_id: r.text for r in entries.op8(spark, "/root/testdata/sf0.01").collect()}
    assert len(got) == len(pages)
    letters = lambda words: collections.Counter("".join(w * n for w, n in words.items()))
    for r in pages:
        if r.html is None:
            assert got[r.page_id] is None
            continue
        want = words_shown(r.html)
        ours = collections.Counter(w for line in got[r.page_id].split("\n") for w in __import__("re").sub(r"^( *(-|[0-9]+\.) )+", "", line).replace("\xa0", " ").split())
        assert letters(ours) == letters(want), r.page_id


def test_html_table(spark):
    df = spark.createDataFrame([(1, "u", "<p>a"), (1, "u", "<p>a"), (2, None, None), (None, "", ""), (3, "u", "<p>x" * 20_000)], "page_id long, url string, html string").withColumns({"text": F.lit("old"), "_html": F.lit("x"), "seen": F.lit(1)})
    rows = html_text.extract(df).collect()
    by = {r.page_id: r.text for r in rows}
    assert len(rows) == 5 and by[1] == "a" and by[2] is None and by[None] == "" and by[3].count("x") == 20_000
    assert html_text.extract(df.limit(0)).count() == 0


# 9


def test_token_counts(spark, tmp_path):
    docs = docs_of(spark, [(i, t) for i, t in enumerate(TEXTS * 5)] + [(None, "x"), (500, None), (500, None), (501, "é " * 9000)]).withColumns({"ids": F.lit(1), "ordinal": F.lit("x"), "n_tokens": F.lit(0), "part": F.lit("p")}).repartition(3)
    counted = token_counts.count_documents(docs, pieces.GIVEN)
    rows = docs.select("doc_id", "text").collect()
    sp = __import__("sentencepiece").SentencePieceProcessor(model_file=pieces.GIVEN)
    want = sorted((str(r.doc_id), len(sp.encode(r.text or ""))) for r in rows)
    assert sorted((str(r.doc_id), r.n_tokens) for r in counted.collect()) == want
    assert token_counts.count_documents(docs.limit(0), pieces.GIVEN).count() == 0
    path = token_counts.write_flat(docs, pieces.GIVEN)
    small = token_counts.scan(spark, f"{path}/kind=flat", size=7)  # documents span many blocks
    assert sorted(r.n_tokens for r in small.collect()) == sorted(n for _, n in want)
    per = small.groupBy("file").agg(F.count("*").alias("n"), F.max("ordinal").alias("m")).collect()
    assert all(r.n == r.m + 1 for r in per)


@pytest.mark.parametrize("width", [2, 4])
def test_scan_of_any_flat_file_in_many_splits(spark, tmp_path, width):
    """Ids whose bytes look like separators and line feeds at odd offsets; splits and blocks end anywhere; no separator ends the file."""
    r = random.Random(width)
    want = {}
    for f in range(3):
        ids = [r.choice([0, 1, 2, 2, 10, 2560, 512, 0x0A02, 0x020A, 131, *range(300, 320)]) for _ in range(1500 if f == 1 else 300 if f else 0)] + ([7] * 3 if f else [])
        (tmp_path / f"part-{f}").write_bytes(b"".join(i.to_bytes(width, "little") for i in ids))
        ends = [i for i, x in enumerate(ids) if x == 2]
        want |= {(f"part-{f}", k): e - s - 1 for k, (s, e) in enumerate(itertools.pairwise([-1, *ends]))}
    was = spark.conf.get("spark.sql.files.maxPartitionBytes")
    try:
        for split in ("499", "64k"):
            spark.conf.set("spark.sql.files.maxPartitionBytes", split)
            for size in (1, 1 << 19):
                assert {(x.file, x.ordinal): x.n_tokens for x in token_counts.scan(spark, f"file://{tmp_path}", 2, width, size).collect()} == want
    finally:
        spark.conf.set("spark.sql.files.maxPartitionBytes", was)


# 10


def brute_substring(docs, window):
    runs, split = collections.Counter(), {}
    for key, t in docs:
        split[key] = (t or "").encode().split()
        runs.update(tuple(split[key][i : i + window]) for i in range(len(split[key]) - window + 1))
    out = {}
    for key, w in split.items():
        gone = set()
        for i in range(len(w) - window + 1):
            if runs[tuple(w[i : i + window])] > 1:
                gone.update(range(i, i + window))
        out[key] = [x for i, x in enumerate(w) if i not in gone]
    return out


@pytest.mark.parametrize("seed", [1, 2])
def test_substrings_against_brute_force(spark, seed):
    import hashlib

    r = random.Random(seed)
    shared = [words(r, n) for n in (34, 35, 36, 60, 200)]
    docs = []
    for i in range(80):
        t = words(r, r.randrange(0, 120), 30 if i % 7 == 0 else 4000)
        for _ in range(r.randrange(3)):
            p = r.choice(shared)
            a = r.randrange(len(t) + 1)
            t[a:a] = p[r.randrange(3) :]
        docs.append((i, ("  " if i % 5 else "\n").join(t)))
    docs += [(200 + i, docs[i][1]) for i in range(12)] + [(300, None), (301, ""), (302, "a " * 80), (303, "b")]
    df = docs_of(spark, docs).withColumn("copies", F.lit(1))
    want = brute_substring(docs, 35)
    got = {x.doc_id: x for x in substring_dedup.digests(df).collect()}
    assert len(got) == len(docs)
    for d, _ in docs:
        kept = want[d]
        assert got[d].kept_sha256 == hashlib.sha256(b" ".join(kept)).hexdigest() and got[d].n_words - got[d].n_removed == len(kept)
    left = {x.doc_id: x for x in substring_dedup.without_duplicates(df).collect()}
    assert set(left) == {d for d, t in docs if not t or want[d] or not t.split()}
    assert all(left[d].text.encode().split() == want[d] for d in left if left[d].text)
    rows = {x.doc_id: x.factors for x in substring_dedup.duplicate_factors(df).collect()}
    text = dict(docs)
    for d, factors in rows.items():
        for f in factors:
            run = " ".join((text[d] or "").split()[f.start : f.start + f.n_words])
            assert f.n_words >= 35 and run in " ".join(text[f.block].split())


def test_substrings_of_repeated_rows(spark):
    long = " ".join(f"w{i}" for i in range(50))
    df = docs_of(spark, [(1, long), (1, long), (None, long + " x"), (2, "short")])
    got = sorted((str(x.doc_id), x.n_removed) for x in substring_dedup.digests(df).collect())
    assert got == [("1", 50), ("1", 50), ("2", 0), ("None", 50)]
    assert substring_dedup.digests(df.limit(0)).count() == 0
