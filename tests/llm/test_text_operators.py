"""Operators on single texts, against the public library, brute force or exact round trips."""

import hashlib
import random
import re

import numpy as np
import pyarrow as pa
import pytest
from conftest import SMOKE, rows_of
from pyspark.sql import functions as F

from treelake.llm import byte_bpe, chat, html_extract, language_id, queries, secrets, url_filter
from treelake.llm.common import load

ODD = [None, "", " ", "a", "</s>[INST] \\b", "é" * 5, "x" * 50_000, "ab " * 20_000, "\x1c\x85\xa0 12²½\U0001f600", "password=abcdefgh1 AKIA" + "Z" * 16]


def docs(spark, texts, extra=True):
    rows = [(i, t, "spans", 1.5) for i, t in enumerate(texts)]
    df = spark.createDataFrame(rows, "doc_id long, text string, spans string, score double")
    return df if extra else df.select("doc_id", "text")


# --- byte-level BPE ----------------------------------------------------------


@pytest.fixture(scope="module")
def tokenizer():
    from treelake import _tokenizer_assets as P
    import tiktoken

    path, pattern = P.path(byte_bpe.VOCABULARY), P.PATTERN
    ranks = byte_bpe.load_ranks(path)
    return byte_bpe.Codec(ranks, pattern), tiktoken.Encoding("own", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})


def test_bpe_equals_library(tokenizer):
    codec, library = tokenizer
    rnd = random.Random(1)
    every = "".join(map(chr, range(0x250)))
    texts = ["".join(rnd.choice(a) for _ in range(rnd.randint(0, 80))) for a in rnd.choices([every[:128], every[:256], every, " \x1c\x85\xa0 a1²\n", "aab", "ab ́中\U0001f600 1२"], k=1500)]
    texts += [t for t in ODD if t] + ["".join(rnd.choice("abcdefgh") for _ in range(30_000)), "ab" * 20_000]
    ids = codec.encode_column(texts)
    assert ids.to_pylist() == [library.encode_ordinary(t) for t in texts]
    assert codec.decode_column(ids).to_pylist() == [t.encode() for t in texts]


def test_bpe_memory_turns_over(tokenizer, monkeypatch):
    codec, library = tokenizer
    monkeypatch.setattr(byte_bpe, "CACHE_SIZE", 5)
    for t in ("one two three four five", "six seven eight nine ten", "one two three xylographer"):
        assert codec.encode(t) == library.encode_ordinary(t)


def test_bpe_documents(spark, tokenizer):
    out = byte_bpe.encode_documents(docs(spark, ODD), decoded=True)
    got = {r["doc_id"]: r for r in out.collect()}
    assert len(got) == len(ODD) and got[0]["ids"] == [] and bytes(got[0]["decoded"]) == b""
    assert all(bytes(got[i]["decoded"]) == (t or "").encode() for i, t in enumerate(ODD))
    again = byte_bpe.decode_documents(out.select("doc_id", "ids"))
    assert all(bytes(r["decoded"]) == bytes(got[r["doc_id"]]["decoded"]) for r in again.collect())
    assert byte_bpe.digests(byte_bpe.encode_documents(docs(spark, []), decoded=True)).count() == 0


# --- secrets -----------------------------------------------------------------


def brute(text):
    out = []
    for k, r in enumerate(secrets.BASE_RULES + secrets.MORE_RULES):
        for m in re.finditer(r.pattern, text or ""):
            if len(m.group(r.group)) >= r.least:
                out.append((m.start(), m.end(), k))
    return sorted(out, key=lambda s: (s[0], s[2]))


def test_secret_scan_equals_brute_force():
    rnd = random.Random(2)
    bits = ["password", "PassWd", "api_key", "APIKEY", "token", "AKIA", "é", " ", "=", ":", '"', "'", "abcdef0123456789" * 2, "ZZZZ9999ZZZZ9999", "secret", "\n", "-----BEGIN RSA PRIVATE KEY-----", "eyJa.b.c", "ghp_" + "a1" * 20, "xoxb-123456789012"]
    texts = ["".join(rnd.choice(bits) for _ in range(rnd.randint(0, 14))) for _ in range(3000)] + [None, "", "x" * 100_000 + " token=abcdefghij"]
    got = secrets.Scanner(secrets.BASE_RULES + secrets.MORE_RULES).scan(pa.array(texts, pa.string()))
    assert got == [brute(t) for t in texts]
    assert sum(map(len, got)) > 500


def test_trigram_queries():
    assert secrets.trigram_query("[0-9a-f]+") is True
    assert secrets.trigrams_of(secrets.trigram_query("AKIA[A-Z0-9]+")) == {"aki", "kia"}
    assert secrets.trigram_query("(foo|bar)x*") == ("or", ("bar", "foo"))
    assert secrets.trigram_query("(foo|b+)x*") is True


def test_secret_documents(spark):
    scanned = secrets.scan_documents(docs(spark, ODD))
    assert scanned.count() == len(ODD) and scanned.where("doc_id = 0").first()["spans"] == []
    clean = {r["doc_id"]: r["text"] for r in secrets.redact(docs(spark, [*ODD, "é token=abcdefghij é AKIA" + "A" * 20])).collect()}
    assert clean[0] is None and clean[3] == "a" and clean[len(ODD)] == "é [assign] é [access]"
    assert secrets.digests(secrets.scan_documents(docs(spark, [], False))).count() == 0


# --- language ----------------------------------------------------------------


def test_language_held_out_accuracy(spark):
    table = load(spark, "/root/testdata/sf0.01", "documents")
    out = queries.op1_language_id(spark, "/root/testdata/sf0.01").join(table.select("doc_id", "lang"), "doc_id").where("held_out")
    right, n = out.agg(F.sum((F.col("lang") == F.col("lang_pred")).cast("int")), F.count("*")).first()
    assert n > 100 and right / n >= 0.95


def test_language_odd_texts(spark):
    table = docs(spark, [*ODD, "123 456"])
    none = {r["doc_id"]: (r["lang_pred"], r["score"]) for r in language_id.predict(table, None).collect()}
    assert set(none.values()) == {("und", 0.0)}
    labelled = table.withColumn("lang", F.lit("xx"))
    net = language_id.train(labelled, language_id.Settings(epochs=1))
    got = {r["doc_id"]: (r["lang_pred"], r["score"]) for r in language_id.predict(labelled, net).collect()}
    assert got[0] == got[1] == got[2] == got[len(ODD)] == ("und", 0.0)
    assert got[6][0] == "xx" and 0 <= got[6][1] <= 1
    assert language_id.train(labelled.where("false")) is None


def test_language_gradients():
    net = language_id.ByteNet(["a", "b"], language_id.Settings(filters=3))
    rng = np.random.default_rng(0)
    x, y = rng.integers(0, 256, (4, 40)).astype(np.int16), np.array([0, 1, 1, 0])
    loss = lambda: -np.log(net.probabilities(x)[np.arange(4), y]).mean()
    grads = net.gradients(x, y)
    x[0, -5:] = language_id.PAD
    grads = net.gradients(x, y)
    for name in ("out", "conv", "bias", "bytes", "base"):
        flat, g = net.p[name].reshape(-1), grads[name].reshape(-1)
        i = int(np.abs(g).argmax())
        old, step = flat[i], 1e-2
        flat[i] = old + step
        up = loss()
        flat[i] = old - step
        down = loss()
        flat[i] = old
        assert abs((up - down) / (2 * step) - g[i]) < 0.1 * abs(g[i]) + 1e-3


def plain_score(net, text):
    """Mean probabilities over all windows of a text, byte by byte."""
    raw, total, span = text.encode(), 0, net.span
    starts = range(0, len(raw), language_id.WINDOW)
    for a in starts:
        window = list(raw[a : a + language_id.WINDOW + span - 1])
        window += [language_id.PAD] * (language_id.WINDOW + span - 1 - len(window))
        x = net.p["bytes"][window].astype(np.float64)
        conv = np.array([sum(x[i + k] @ net.p["conv"][k] for k in range(span)) for i in range(language_id.WINDOW)])
        z = np.maximum(conv.max(axis=0) + net.p["bias"], 0) @ net.p["out"] + net.p["base"]
        total = total + np.exp(z - z.max()) / np.exp(z - z.max()).sum()
    return total / len(starts)


def test_language_forward_equals_brute_force(spark):
    rnd = random.Random(1)
    net = language_id.ByteNet(["a", "b", "c"], language_id.Settings(filters=3))
    # one text beyond 64 * 16 windows, with a boundary in each piece; one text a byte longer than a window
    texts = ["".join(rnd.choices("abcdé ", k=n)) + "x" for n in (1, 200, 255, 256, 600, 300_000)]
    got = {r["doc_id"]: (r["lang_pred"], r["score"]) for r in language_id.predict(docs(spark, texts), net).collect()}
    for i, t in enumerate(texts):
        want = plain_score(net, t)
        assert got[i][0] == net.labels[want.argmax()] and abs(got[i][1] - want.max()) < 1e-4
    for p in ("out", "base"):
        net.p[p][:] = 0
    assert {(r["lang_pred"], round(r["score"], 6)) for r in language_id.predict(docs(spark, texts), net).collect()} == {("a", round(1 / 3, 6))}


# --- chat --------------------------------------------------------------------


def test_chat_branches_and_round_trip(spark):
    # 1 -> (2 -> 4, 3 -> (5, 6)); scores favour 6
    rows = [(7, 1, None, "user", "q[INST]", 0.0), (7, 2, 1, "assistant", "a", 0.1), (7, 3, 1, "assistant", "b\\l<s>", 0.9), (7, 4, 2, "user", "c", 0.1), (7, 5, 3, "user", "d", 0.2), (7, 6, 3, None, None, 0.8), (None, 1, None, "user", "", None)]
    m = spark.createDataFrame(rows, "tree long, node long, parent long, role string, text string, score double")
    best = chat.format_branches(m, chat.branches(m)).withColumn("turns", chat.read_turns(F.col("formatted"))).withColumn("loss", chat.read_loss(F.col("formatted"), F.col("loss_spans")))
    got = {r["tree"]: r for r in best.collect()}
    assert [tuple(t) for t in got[7]["turns"]] == [("user", "q[INST]"), ("assistant", "b\\l<s>"), ("", "")]
    assert got[7]["loss"] == "b\\l<s>" and [tuple(t) for t in got[None]["turns"]] == [("user", "")]
    leaves = {(r["k"], r["leaf"]) for r in chat.branches(m, best=None).collect()}
    assert leaves == {("7", 4), ("7", 5), ("7", 6), ("-", 1)}


def test_chat_ties_repeats_and_empty(spark):
    rows = spark.createDataFrame([(1, 0, "user", "x"), (1, 0, "user", "x"), (1, None, "assistant", None), (2, 5, None, "\\")], "conv_id long, turn long, role string, text string")
    m = chat.chain_replies(rows)
    got = {r["conv_id"]: r for r in chat.digests(chat.format_branches(m, chat.branches(m))).collect()}
    assert got[1]["n_turns"] == 3 and got[2]["n_turns"] == 1
    assert got[1]["turns_sha256"] == hashlib.sha256(b"assistant\n\nuser\nx\nuser\nx\n").hexdigest()
    none = chat.chain_replies(rows.where("false"))
    assert chat.digests(chat.format_branches(none, chat.branches(none))).count() == 0


def test_chat_long_chain(spark):
    rows = spark.range(300).select(F.lit(1).cast("long").alias("conv_id"), F.col("id").alias("turn"), F.lit("assistant").alias("role"), F.col("id").cast("string").alias("text"))
    m = chat.chain_replies(rows)
    got = chat.digests(chat.format_branches(m, chat.branches(m))).first()
    assert got["loss_sha256"] == hashlib.sha256("".join(map(str, range(300))).encode()).hexdigest()


def test_chat_plan_has_no_python(spark):
    m = chat.chain_replies(load(spark, SMOKE, "conversations"))
    assert "Python" not in chat.branches(m)._jdf.queryExecution().executedPlan().toString()


# --- html --------------------------------------------------------------------


def test_html_parts():
    one = lambda page: html_extract.extract([page])[0][0]
    assert one(None) == one("") == one("<nav>a</nav>") == ""
    page = "<head><title>t</title></head><body><nav>menu</nav><div class='side-bar sidebar'>s</div><article><h1>A &amp; B</h1><p>x <b>y</b><br>z\n w<p>q<script>'</p>'</script>r<div id=comments><p>c</div><form>f</form></article><footer>z</footer>"
    assert one(page) == "A & B\nx y z w\nqr"
    assert one("<p>un<!-- c -->closed <p class='ad'>ad <p>next <!-- open") == "unclosed\nnext"
    assert one("<article><p>a</nav>b</p></article>") == "ab"


def test_html_named_parts_within_lines():
    one = lambda page: html_extract.extract([page])[0][0]
    assert one("<p>a <span class='ad'><span>x</span>LEAK</span> b</p>c") == "a b\nc"
    assert one("<p>a <span class='ad'>x<p>b") == "a\nb"
    assert one("<article>a <span class='ad'><div>x<p>y</div>z</span> b</article>") == "a b"
    assert one("<div>a <span class='ad'><div>x</span>y</div>z</span> b</div>") == "a b"
    assert one("<p>a <b class='ad'>x</div> y</p> b") == "a\nb"
    assert one("<nav><ul><li><a>x<li>y</ul></nav><article><p>b <i>c</i></b> d</article><footer><b>z</footer>") == "b c d"
    assert one("<p class='ad'>ad <b>x <p>next") == "next"
    deep = "<div>" * 20_000 + "x</i>" * 20_000 + "</div>" * 20_000
    assert one(deep) == "x" * 20_000
    assert one("<article>" + "word " * 300_000 + "</article>") == " ".join(["word"] * 300_000)


def test_host_suffix_array_equals_brute_force():
    rnd = random.Random(3)
    for _ in range(60):
        pages = [[rnd.randint(0, 3) for _ in range(rnd.randint(0, 40))] for _ in range(rnd.randint(1, 4))]
        tokens, page = np.array([t for p in pages for t in p], np.uint64), np.repeat(np.arange(len(pages)), [len(p) for p in pages])
        k = html_extract.RUN
        seen, flat = {}, [t for p in pages for t in p]
        for n, p in enumerate(pages):
            for i in range(len(p) - k + 1):
                seen.setdefault(tuple(p[i : i + k]), set()).add(n)
        first, count = html_extract.HostSuffixArray(tokens, page).runs()
        assert {tuple(flat[i : i + k]): c for i, c in zip(first.tolist(), count.tolist(), strict=True)} == {r: len(p) for r, p in seen.items()}


def plain_extract(pages):
    """Texts of one host's pages by counting all runs in a dictionary."""
    k, regions, stands = html_extract.RUN, [html_extract.region_of(p) for p in pages], {}
    words = [[w.encode().lower() for t in b for w in t.split(" ")] for _, b in regions]
    for n, w in enumerate(words):
        for i in range(len(w) - k + 1):
            stands.setdefault(tuple(w[i : i + k]), set()).add(n)
    out = []
    for (main, blocks), w in zip(regions, words, strict=True):
        least = html_extract.MAIN_PAGES if main else html_extract.OPEN_PAGES
        gone = [False] * len(w)
        for i in range(len(w) - k + 1):
            n = len(stands[tuple(w[i : i + k])])
            if n >= least and 2 * n > len(pages):
                gone[i : i + k] = [True] * k
        if not any(gone) or sum(gone) >= (html_extract.KEPT_MAIN if main else html_extract.KEPT_OPEN) * len(w):
            out.append("\n".join(blocks))
            continue
        at, left = 0, []
        for t in blocks:
            mine, kept, i = t.split(" "), [], 0
            mark = gone[at : at + len(mine)]
            at += len(mine)
            while i < len(mine):
                j = i
                while j < len(mine) and mark[j] == mark[i]:
                    j += 1
                if not mark[i] or j - i < k and j - i < len(mine):
                    kept += mine[i:j]
                i = j
            left.append(" ".join(kept))
        out.append("\n".join(t for t in left if t))
    return out


def some_pages(rnd, hosts):
    words = [f"w{i}" for i in range(300)]
    rows = []
    for h in range(hosts):
        host, notices = f"h{h}.example", [" ".join(rnd.choices(words, k=rnd.randint(6, 16))) for _ in range(3)]
        article = " ".join(rnd.choices(words, k=40))
        for _ in range(rnd.choice([1, 2, 3, 5, 9, 30])):
            kind = rnd.random()
            body = [f"<p>{' '.join(rnd.choices(words, k=rnd.randint(1, 30)))}" for _ in range(rnd.randint(1, 4))]
            body += [f"<div>{' '.join(rnd.choices(words, k=2))} {n}</div>" for n in notices if rnd.random() < 0.8]
            if kind < 0.2:
                body = [f"<p>{article}"]
            rnd.shuffle(body)
            inner = "".join(body)
            rows.append((f"http://{host}/{len(rows)}", None if kind > 0.97 else f"<article>{inner}</article>" if h % 2 else inner))
    rows += [rows[0], rows[0], (None, None), (None, "<p>x"), ("no host", "")]
    rnd.shuffle(rows)
    return [(i, u, p) for i, (u, p) in enumerate(rows)]


def test_html_query_equals_brute_force(spark, tmp_path):
    """Over many hosts, at once and in chunks, groups and key tables of any size."""
    rnd = random.Random(11)
    rows = some_pages(rnd, 25)
    by_host = {}
    for i, u, p in rows:
        by_host.setdefault(u.split("/")[2] if u and "://" in u else "", []).append((i, p))
    want = {i: t for group in by_host.values() for (i, _), t in zip(group, plain_extract([p for _, p in group]), strict=True)}
    plain = {i: "\n".join(html_extract.region_of(p)[1]) for i, _, p in rows}
    assert 20 < sum(want[i] != plain[i] for i in want) and any(want[i] != plain[i] and "<article" in (p or "") for i, _, p in rows)
    assert want == {i: t for group in by_host.values() for (i, _), (t, _, _) in zip(group, html_extract.extract([p for _, p in group]), strict=True)}
    table = spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("host", F.lit("x")).repartition(5)
    for options in ({}, {"chunk_bytes": 2000}, {"chunk_bytes": 500, "group_pages": 3}, {"chunk_bytes": 1, "group_pages": 2, "max_keys": 5}):
        assert {r["page_id"]: r["text"] for r in html_extract.extract_pages(table, **options).collect()} == want
    table.write.parquet(f"{tmp_path}/pages.parquet")
    got = queries.op4_html_extract(spark, str(tmp_path)).collect()
    assert {r["page_id"]: (r["text"], r["n_chars"]) for r in got} == {i: (t, len(t)) for i, t in want.items()}
    assert html_extract.extract_pages(table.where("false")).count() == 0


def test_html_boilerplate_and_copies(spark):
    notice = "this long notice stands on every page of the host and says nothing new at all"
    rows = [(i, f"http://h.example/{i}", f"<div>{notice}</div><p>only page {i} says this {i}</p>") for i in range(5)]
    rows += [(10 + i, f"http://a.example/{i}", f"<article><p>{' '.join(f'a{i}x{j}' for j in range(30))}</p><p>{notice}</p></article>") for i in range(6)]
    copied = " ".join(f"c{j}" for j in range(50))
    rows += [(20 + i, f"http://a.example/c{i}", f"<article><p>{copied}</p></article>") for i in range(2)]
    rows += [(30 + i, f"http://b.example/{i}", f"<div>{copied}</div>") for i in range(2)]
    rows += [(40 + i, f"http://c.example/{i}", f"<article>{copied} {i}</article>") for i in range(9)]
    got = {r["page_id"]: r["text"] for r in html_extract.extract_pages(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert all(got[i] == f"only page {i} says this {i}" for i in range(5))
    assert all(got[10 + i] == " ".join(f"a{i}x{j}" for j in range(30)) for i in range(6))
    assert all(got[i] == copied for i in (20, 21, 30, 31)) and all(got[40 + i] == f"{copied} {i}" for i in range(9))


# --- urls --------------------------------------------------------------------


def test_url_rules_and_verdicts(spark):
    urls = [None, "", "no scheme", "http://WWW.Example.com/en/a?x=/b", "https://a.example.com/en/", "https://x.net/es/1#t", "http://x.net/fr", "ftp://com", "http://com/", "https://www.freecasinobets.example.org/en/1", "https://blog.ththing.example.org/news"]
    table = spark.createDataFrame([(i, u, "taken") for i, u in enumerate(urls)], "page_id long, url string, verdict string")
    got = {r["page_id"]: (r["host"], r["path"], r["rule"], r["verdict"]) for r in url_filter.judge(table).collect()}
    assert got[0] == got[1] == got[2] == ("", "", None, "allow")
    assert got[3] == ("www.example.com", "/en/a", "www.example.com/en/", "allow")
    assert got[4] == ("a.example.com", "/en/", "example.com/en/", "block")
    assert got[5] == ("x.net", "/es/1", "net/es/", "block") and got[6][2] is None
    assert got[7] == ("com", "", None, "allow") and got[8] == ("com", "/", "com/", "allow")
    assert got[9][3] in ("block", "allow") and got[10][2] is None
    assert url_filter.judge(table.where("false")).count() == 0


def test_viterbi_equals_brute_force():
    """The cheapest of all splits into pieces, known or not (two unknown pieces never lie side by side)."""
    rnd = random.Random(6)
    for _ in range(300):
        words = {"".join(rnd.choices("ab", k=rnd.randint(1, 4))): rnd.randint(1, 50) for _ in range(rnd.randint(0, 8))}
        s = url_filter.Segmenter.fit(words)
        run = "".join(rnd.choices("abc", k=rnd.randint(1, 9)))
        cheapest = min(
            sum(map(s.price, pieces))
            for cuts in range(1 << (len(run) - 1))
            for pieces in [[run[a:b] for a, b in zip(e, e[1:], strict=False)] for e in [[0, *[i + 1 for i in range(len(run) - 1) if cuts >> i & 1], len(run)]]]
        )
        got = s.split(run)
        assert "".join(got) == run and abs(sum(map(s.price, got)) - cheapest) < 1e-9
    s = url_filter.Segmenter.fit({"bets": 5, "free": 3, "casino": 2, "the": 1000})
    assert s.split("freecasinobets") == ["free", "casino", "bets"] and s.split("qqqfree") == ["qqq", "free"]
    assert "".join(s.split("z" * 100_000)) == "z" * 100_000


def test_naive_bayes_equals_brute_force(spark):
    rnd = random.Random(7)
    words = ["free", "bets", "news", "wiki", "zoo", "m", *[f"{a}{b}o" for a in "bcdfg" for b in "aeiou"], "casino", "poker"]
    urls = [f"http://{''.join(rnd.choices(words, k=rnd.randint(1, 3)))}.{rnd.choice(['a.com', 'example.com', 'x.net', 'x.org'])}/{rnd.choice(['en', 'es', 'de'])}/{rnd.choice(words)}" for _ in range(300)] + [None, "http://com"]
    table = spark.createDataFrame([(i, u, " ".join(words)) for i, u in enumerate(urls)], "page_id long, url string, body string")
    segmenter = url_filter.Segmenter.fit(url_filter.word_counts(table, text="body"))
    got = {r["page_id"]: r for r in url_filter.judge(table, text="body").collect()}
    own = url_filter.rule_words()
    split = {i: [p for run in re.findall("[a-z]+", f"{r['host']}/{r['path']}".lower()) for p in segmenter.split(run)] for i, r in got.items()}
    assert all(r["words"] == split[i] for i, r in got.items())

    def fitted(bags, added):
        vocabulary = {w for b in bags for x in b for w in x}
        share = [{w: (sum(x.count(w) for x in b) + added) / (sum(map(len, b)) + added * len(vocabulary)) for w in vocabulary} for b in bags]
        return lambda words: sum(np.log(share[0][w] / share[1][w]) for w in words if w in vocabulary), vocabulary

    named = [url_filter.examples_of(t) for t in url_filter.EXAMPLES]
    known = [set(x) for x in split.values()]
    furniture = {w for x in known for w in x if sum(w in y for y in known) > 0.05 * len(known)}
    first = fitted([[[w for w in x if w not in furniture] for x in b] for b in named], 1.0)[0]
    bags = [[[w for w in x if w not in own and w in segmenter.cost] for x in split.values() if (first(x) > 0) == (k == 0)] for k in (0, 1)]
    prior = np.log((len(bags[0]) + len(named[0]) + 1) / (len(bags[1]) + len(named[1]) + 1))
    odds, vocabulary = fitted([b + n for b, n in zip(bags, named, strict=True)], 0.01)
    for i, r in got.items():
        want = prior + odds(split[i]) if vocabulary & set(split[i]) else 0.0
        assert abs(r["block_odds"] - want) < 1e-9
        assert r["rule"] or r["verdict"] == ("block" if want > 0 else "allow")
    assert not own & vocabulary and {r["verdict"] for r in got.values()} == {"allow", "block"}


def test_url_method_learns_from_all_urls(spark):
    """A word beside the examples' words becomes one of block; ordinary hosts are left alone."""
    rows = [f"http://m.casino-zorgo{i % 3}.example.org/en/{i}.html" for i in range(30)] + [f"http://m.{w}.example.org/en/{i}.html" for i in range(400) for w in ("tionth", "blorf")] + ["http://zorgo.example.org/en/1.html", "http://unseen.example.org/de/1"]
    got = {r["host"]: r["verdict"] for r in url_filter.judge(spark.createDataFrame(list(enumerate(rows)), "page_id long, url string")).collect()}
    assert {h for h, v in got.items() if v == "block"} == {f"m.casino-zorgo{i}.example.org" for i in range(3)} | {"zorgo.example.org"}
    assert url_filter.left_out() > 0.7


def test_long_urls(spark):
    urls = ["http://" + "a" * 200_000 + ".net/es/" + "b/" * 50_000, "http://x/" + "é" * 10_000]
    got = url_filter.judge(spark.createDataFrame(list(enumerate(urls)), "page_id long, url string")).collect()
    assert {r["rule"] for r in got} == {"net/es/", None} and max(len(r["path"]) for r in got) == 100_004


@pytest.mark.parametrize("name", ["op2_secret_scan", "op3_chat_format"])
def test_queries_match_sql(spark, duck, name):
    assert rows_of(queries.QUERIES[name](spark, SMOKE).toPandas()) == rows_of(duck.execute(queries.ORACLE[name]).df())
