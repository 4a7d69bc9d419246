"""The training-data operators against brute force, and on nulls, empties, ties, repeats and odd columns."""

import hashlib
import zlib

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from nnhash.llm import chat, decontam, media, neardup, packing, quality, queries, repeats, toxicity, urlrules, warc
from nnhash.llm.common import Scratch
from nnhash.llm.components import connected_components

WORDS = "alpha beta gamma delta epsilon zeta eta theta iota kappa lambda mu nu xi omicron pi rho sigma tau upsilon phi chi psi omega".split()


def rng(seed=0):
    return np.random.Generator(np.random.PCG64(seed))


def prose(r, n):
    return " ".join(WORDS[i] + str(r.integers(60)) for i in r.integers(len(WORDS), size=n))


def docs_of(spark, texts, **more):
    rows = [(i, t) for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, "doc_id long, text string")


# --- components ---------------------------------------------------------------------------------------------------


@settings(max_examples=3, deadline=None)
@given(st.lists(st.tuples(st.integers(0, 15), st.integers(0, 15)), max_size=20))
def test_components_equal_union_find(spark, edges):
    got = {r["node"]: r["component"] for r in connected_components(spark.createDataFrame(edges, "a long, b long"), Scratch(spark, "t")).collect()}
    parent = {x: x for e in edges for x in e if e[0] != e[1]}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in edges:
        if a != b:
            lo, hi = sorted((root(a), root(b)))
            parent[hi] = lo
    assert got == {x: root(x) for x in parent}


# --- URL rules ----------------------------------------------------------------------------------------------------


def judge_one(url, rules, default="allow"):
    if url is None or "://" not in url:
        host = path = ""
    else:
        rest = url.split("://", 1)[1]
        cut = min([rest.find(c) for c in "/?#" if c in rest], default=len(rest))
        host = "".join(c.lower() if "A" <= c <= "Z" else c for c in rest[:cut])
        path = rest[cut:]
        path = path[: min([path.find(c) for c in "?#" if c in path], default=len(path))]
    fit = [(len(h + p), len(h), h + p, v) for h, p, v in rules if (host == h or host.endswith("." + h)) and path.startswith(p)]
    best = max(fit, default=None)
    return host, path, best and best[2], best[3] if best else default


def test_url_rules_equal_brute_force(spark):
    rules = [*queries.RULES, ("a.b.c", "", "block"), ("b.c", "/x", "allow"), ("c", "", "block"), ("b-c", "/", "block")]
    r = rng(1)
    hosts = ["a.b.c", "b.c", "c", "x.a.b.c", "b-c", "ab.c", "net", "EXAMPLE.net", "www.example.net", "example.com", "a..net", "net.", "fr.org", ""]
    urls = [f"{s}{hosts[r.integers(len(hosts))]}{p}" for s in ("http://", "x://", "//") for p in ("", "/", "/en/", "/de/1?q=/fr/", "/fr/#x", "/x", "?a", "#b", "/xy/://z") for _ in range(4)]
    urls += [None, "", "://", "http://", "http://" + "a" * 5000 + ".net/" + "y" * 5000, "http://ÄB.net/\nen/"]
    df = spark.createDataFrame([(i % 50, u, "clash", i) for i, u in enumerate(urls)], "page_id long, url string, host string, `od.d` long")
    table = urlrules.rule_table(spark, rules)
    got = {r["od.d"]: (r["host"], r["path"], r["rule"], r["verdict"]) for r in urlrules.judge(df, table, salts=5).collect()}
    assert got == {i: judge_one(u, rules) for i, u in enumerate(urls)}
    assert urlrules.judge(df.limit(0), table).count() == 0
    assert urlrules.judge(df, table.where("host = 'none'")).where("rule is not null").count() == 0
    assert urlrules.judge(df, table.union(table), salts=3).count() == len(urls)


# --- chat ---------------------------------------------------------------------------------------------------------


def test_chat_folds_events(spark):
    log = spark.createDataFrame(
        [
            (1, 0, 0, "message", "user", "hi"), (1, 1, 0, "message", "assistant", "a"), (1, 1, 1, "delta", None, "b"), (1, 1, 2, "delta", None, "c"),
            (1, 2, 0, "message", "user", "old"), (1, 0, 5, "edit", None, "hello"), (2, 0, 0, "message", "user", "q"), (2, 1, 0, "message", "assistant", "bad"), (2, 2, 0, "message", "user", "later"),
            (2, 1, 3, "regenerate", None, None), (2, 1, 4, "message", "assistant", "good"), (None, None, None, None, None, None), (3, 0, 0, "delta", "user", "only"),
        ],
        "conv_id long, turn long, seq long, kind string, role string, text string",
    )
    got = {}
    for r in sorted(chat.render(log).collect(), key=lambda r: (r["conv_id"] or 0, r["message"])):
        got.setdefault(r["conv_id"], []).append(chat.parse(r["body"]))
    assert got[1] == [("user", "hello"), ("assistant", "abc"), ("user", "old")]
    assert got[2] == [("user", "q"), ("assistant", "good")]
    assert got[None] == [("", "")] and got[3] == [("user", "only")]
    assert chat.render(log.limit(0)).count() == 0 and chat.digests(chat.render(log.limit(0))).count() == 0




def test_replayed_log_gives_the_turns_back(spark):
    """Nulls, repeated rows, one turn named twice, clashing columns: the log has all kinds of events and folds back."""
    rows = [(1, 0, "user", "hello"), (1, 1, "assistant", "abc"), (1, 1, "assistant", "abc"), (2, 0, None, None), (2, 5, "assistant", "x" * 9), (None, 0, "user", "n"), (3, None, "assistant", "q"), (4, 0, "user", ""), (4, 1, "user", "b"), (4, 2, "user", "third"), (4, 3, "assistant", "last one")]
    df = spark.createDataFrame([(*r, 7, "k") for r in rows], "conv_id long, turn long, role string, text string, seq long, kind string")
    log = chat.replayed(df)
    assert {r["kind"] for r in log.select("kind").distinct().collect()} == {"message", "delta", "edit", "regenerate"}
    got = sorted(((r["conv_id"] or -1), r["message"], *chat.parse(r["body"])) for r in chat.render(log).collect())
    want = {}
    for conv, turn, role, text in sorted(rows, key=lambda r: (r[0] or -1, -1 if r[1] is None else r[1], r[2] or "", r[3] or "")):
        want.setdefault(conv or -1, []).append((role or "", text or ""))
    assert got == sorted((c, i, *m) for c, ms in want.items() for i, m in enumerate(ms))
    assert chat.render(chat.replayed(df.limit(0))).count() == 0


@settings(max_examples=200, deadline=None)
@given(st.text(alphabet="<|\\im_start>\nan:é"))
def test_escapes_are_reversible(text):
    assert chat.unescape(chat.escape(text)) == text and "<|" not in chat.escape(text)


def test_chat_query_equals_brute_force(spark, sf):
    got = {r["conv_id"]: r.asDict() for r in queries.op1_chat_formatting(spark, sf).collect()}
    rows = sorted(((r["conv_id"], r["turn"], r["role"] or "", r["text"] or "") for r in spark.read.parquet(f"{sf}/conversations.parquet").collect()))
    rows += [(-1, 0, "user", queries.TRICKY), (-1, 1, "assistant", queries.TRICKY)]
    for conv, g in got.items():
        own = [r for r in rows if r[0] == conv]
        loss = "".join(t for _, _, role, t in own if role == "assistant")
        assert g["n_turns"] == len(own) and g["loss_chars"] == len(loss)
        assert g["turns_sha256"] == hashlib.sha256("".join(f"{r}\n{t}\n" for _, _, r, t in own).encode()).hexdigest()
        assert g["loss_sha256"] == hashlib.sha256(loss.encode()).hexdigest()
    assert len(got) == len({r[0] for r in rows})


# --- media --------------------------------------------------------------------------------------------------------


@settings(max_examples=30, deadline=None)
@given(st.binary(max_size=300_000))
def test_cuts_cover_and_keep_bounds(data):
    ends = media.cuts(data)
    sizes = np.diff([0, *ends])
    assert (ends[-1] if data else 0) == len(data) and (sizes <= media.MOST).all() and (sizes[:-1] > media.LEAST - 1).all()


def test_cuts_follow_content():
    body = rng(3).bytes(400_000)
    a, b = media.cuts(body), media.cuts(b"some bytes before" + body)
    chunks = lambda d, ends: {d[x:y] for x, y in zip([0, *ends], ends, strict=False)}
    assert len(chunks(body, a) & chunks(b"some bytes before" + body, b)) > len(a) * 0.7


def test_texts_of_usual_size_share_chunks():
    """Passages of 12,000 bytes in texts that differ otherwise are found as equal chunks for a third of their bytes."""
    shared = 0
    for seed in range(60):
        r = rng(seed)
        passage = r.bytes(12_000)
        a, b = (media.text_medium(r.bytes(int(r.integers(500, 2500))) + passage + r.bytes(700)) for _ in range(2))
        x, y = ({m[s:e] for s, e in zip([0, *media.cuts(m)], media.cuts(m), strict=False)} for m in (a, b))
        shared += sum(map(len, x & y))
    assert shared > 60 * 12_000 / 3


def test_store_with_a_dictionary_rebuilds_media(spark):
    """Enough text to train a dictionary on: the store is smaller with it and every medium is rebuilt."""
    r = rng(6)
    texts = [prose(r, 700) for _ in range(260)] + [None, ""]
    df = docs_of(spark, texts)
    rows = df.selectExpr("doc_id", "cast(coalesce(text, '') as binary) as b")
    trained, folder = media.dictionary(rows), Scratch(spark, "media").path("packs")
    size = lambda s: s.selectExpr("sum(length)").first()[0]
    assert trained and size(media.chunk_store(media.archive(rows, folder, trained=trained))) < size(media.chunk_store(media.archive(rows, folder)))
    got = {x["id"]: x["payload_sha256"] for x in media.stored_texts(df).collect()}
    assert got == {i: hashlib.sha256(media.payload_of((t or "").encode())).hexdigest() for i, t in enumerate(texts)}


def test_media_store_round_trip(spark):
    r = rng(2)
    texts = [None, "", "x", "y" * 64, "ä" * 32, prose(r, 30_000), prose(r, 400), "x"]
    texts.append("before " + texts[5])
    got = {r["id"]: r for r in media.stored_texts(docs_of(spark, texts)).collect()}
    assert len(got) == len(texts)
    for i, t in enumerate(texts):
        raw = (t or "").encode()
        p = raw + bytes(max(64, -(-len(raw) // 64) * 64) - len(raw))
        g = got[i]
        assert (g["source_bytes"], g["payload_bytes"], g["payload_sha256"], g["tail_crc32"]) == (len(raw), len(p), hashlib.sha256(p).hexdigest(), zlib.crc32(p[-64:]))
        assert g["stored_bytes"] == len(p) + 44 and g["stored_sha256"] == hashlib.sha256(media.wav_of(p)).hexdigest()
    assert got[2]["feature"] == got[7]["feature"] and got[0]["feature"] == got[1]["feature"]
    assert media.stored_texts(docs_of(spark, [])).count() == 0
    rows = docs_of(spark, texts).selectExpr("doc_id", "cast(coalesce(text, '') as binary) as b")
    folder = Scratch(spark, "media").path("packs")
    store = media.chunk_store(media.archive(rows, folder))
    assert store.count() == store.select("digest").distinct().count()
    assert store.count() < sum(len(media.cuts(media.text_medium((t or "").encode()))) for t in texts)


def test_media_of_many_writers(spark, sf):
    """Copies that several tasks write, adjacent or not, are read as one medium; the whole query equals brute force."""
    r = rng(8)
    texts = [prose(r, 40), prose(r, 3000), ""] * 8
    df = docs_of(spark, texts).selectExpr("doc_id", "text", "1 AS digest", "2 AS data", "3 AS media_sha256").repartition(6)
    got = {x["id"]: (x["payload_sha256"], x["feature"]) for x in media.stored_texts(df.coalesce(3).union(df)).collect()}
    assert {i: g[0] for i, g in got.items()} == {i: hashlib.sha256(media.payload_of(t.encode())).hexdigest() for i, t in enumerate(texts)}
    assert len(set(got.values())) == 3

    docs = {d["doc_id"]: (d["text"] or "").encode() for d in spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").collect()}
    rows = queries.op2_media_chunks(spark, sf).collect()
    assert sorted(x["doc_id"] for x in rows) == sorted(docs)
    for x in rows:
        b = docs[x["doc_id"]]
        p, m = media.payload_of(b), media.text_medium(b)
        assert (x["n_bytes"], x["payload_bytes"], x["payload_sha256"], x["tail_crc32"]) == (len(b), len(p), hashlib.sha256(p).hexdigest(), zlib.crc32(p[-64:]))
        assert (x["media_bytes"], x["media_sha256"]) == (len(m), hashlib.sha256(m).hexdigest())


# --- decontamination ----------------------------------------------------------------------------------------------


def least_edits(p, t):
    row = np.zeros(len(t) + 1, int)
    for i, c in enumerate(p):
        new = np.empty_like(row)
        new[0] = i + 1
        for j, d in enumerate(t):
            new[j + 1] = min(row[j] + (c != d), row[j + 1] + 1, new[j] + 1)
        row = new
    return int(row.min())


@settings(max_examples=150, deadline=None)
@given(st.text("abc ", min_size=1, max_size=12), st.text("abc ", max_size=30))
def test_myers_equals_dynamic_programming(p, t):
    assert decontam.Myers(p).best(t, len(p)) == least_edits(p, t)


def plain_words(t):
    """Letters and digits of a text in lower case, told without the operator's code."""
    return "".join(c if c.isalnum() else " " for c in (t or "").lower()).split()


def leaks_brute(items, texts, least=5):
    """By text: the least edits of each item's windows of 20 words, with a space on both sides, to any part of the text."""
    want = {}
    for d, t in enumerate(texts):
        want[d], inside = {}, f" {' '.join(plain_words(t))} "
        for i, item in items.items():
            w = plain_words(item)
            if len(w) < least:
                continue
            for s in range(max(1, len(w) - 19)):
                x = " ".join(w[s : s + 20])
                e = least_edits(f" {x} ", inside)
                if e <= 8 * len(x) // 100:
                    want[d][i] = min(e, want[d].get(i, e))
    return want


def test_decontamination_equals_brute_force(spark):
    r = rng(4)
    items = [prose(r, n) for n in (5, 18, 40, 60)] + [None, "", "a", "one two three four", prose(r, 9)]
    texts = [prose(r, 60) for _ in range(13)] + [None, ""]
    texts[0] += " " + items[2].upper().replace(" ", ",\n ")
    texts[1] = items[3][:40] + " " + prose(r, 40)  # a short overlap stays
    texts[2] += " " + items[1][:30] + "q" + items[1][31:]
    texts[3] += " " + " ".join(items[3].split()[10:45])  # a long part of an item
    texts[4] += " " + items[0]
    texts[5] += " x" + items[0] + "y one two three four a"  # inside other words; too short an item
    texts[6] += " " + items[8].replace(" ", "  ", 2).title() + prose(r, 20_000)
    texts[7] += " " + items[8][:20] + "z" + items[8][20:40] + items[8][41:]
    bench = spark.createDataFrame([(i, t) for i, t in enumerate(items)], "item_id long, text string")
    df = docs_of(spark, texts)
    short = [t if len(t or "") < 5000 else t[:2000] for t in texts]
    want = leaks_brute(dict(enumerate(items)), short)
    found = lambda: {x["doc_id"]: {y["item"]: y["distance"] for y in x["items"]} for x in decontam.matches(df, bench).collect()}
    bad = {d for d, m in want.items() if m}
    assert found() == want and {0, 2, 3, 4, 6} <= bad
    kept = decontam.clean(df, bench)
    assert kept.columns == df.columns and {r["doc_id"] for r in kept.collect()} == set(range(len(texts))) - bad
    old, decontam.BLOCK_CHARS = decontam.BLOCK_CHARS, 200
    try:  # the same in several blocks of items
        assert {r["doc_id"] for r in decontam.clean(df, bench).collect()} == set(range(len(texts))) - bad
        assert found() == want
    finally:
        decontam.BLOCK_CHARS = old
    assert decontam.matches(df, bench.limit(0)).where("size(items) > 0").count() == 0
    assert decontam.clean(df, bench.limit(0)).count() == len(texts) and decontam.clean(df.limit(0), bench).count() == 0


def test_decontamination_odd_tables(spark):
    """Repeated rows, null ids, columns with the names of the results."""
    r = rng(5)
    item = prose(r, 25)
    df = spark.createDataFrame([(1, item, 5), (1, item, 5), (None, item, 6), (2, prose(r, 30), 7), (None, None, 8)], "doc_id long, text string, items int")
    bench = spark.createDataFrame([(None, item, "x"), (3, item, "y"), (3, item, "y")], "item_id long, text string, distance string")
    for size in (decontam.BLOCK_CHARS, 50):
        old, decontam.BLOCK_CHARS = decontam.BLOCK_CHARS, max(size, len(item) // 7)
        try:
            rows = decontam.matches(df, bench).collect()
            assert len(rows) == 5 and sum(len(x["items"]) == 2 or len(x["items"]) == 3 for x in rows) == 3
            assert sorted((x["doc_id"] or -1, x["items"]) for x in decontam.clean(df, bench).collect()) == [(-1, 8), (2, 7)]
        finally:
            decontam.BLOCK_CHARS = old


def test_decontamination_query_equals_brute_force(spark, sf):
    items = {x["item_id"]: x["text"] for x in spark.read.parquet(f"{sf}/benchmark.parquet").collect()}
    texts = {x["doc_id"]: x["text"] for x in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    got = {x["doc_id"]: x for x in queries.op3_decontamination(spark, sf).collect()}
    assert set(got) == set(texts)
    some = [k for k, x in got.items() if x["contaminated"]]
    assert some and len(some) < len(texts) // 2
    for k in sorted(some, key=lambda k: len(texts[k]))[:2]:  # the least distance of the items found
        want = leaks_brute({i: items[i] for i in got[k]["item_ids"]}, [texts[k]])[0]
        assert sorted(want) == got[k]["item_ids"] and min(want.values()) == got[k]["least_distance"]
    clean = " \n ".join(f" {' '.join(plain_words(texts[k]))} " for k in got if k not in set(some))
    for item in items.values():  # no window of 20 words stands unchanged in another document
        w = plain_words(item)
        assert not any(f" {' '.join(w[s : s + 20])} " in clean for s in range(max(1, len(w) - 19)))


def test_passages_from_any_word_on_are_found(spark):
    """20 words of an item from every word on, plain and with edits, against every window of 20 words."""
    r = rng(14)
    item = prose(r, 47)
    w = item.split()
    texts = []
    for s in range(28):
        part = " ".join(w[s : s + 20])
        texts += [f"{prose(r, 15)} {part} {prose(r, 15)}", f"{prose(r, 9)} {part[:30]}q{part[31:70]}{part[72:]} {prose(r, 9)}", f"{prose(r, 15)} {' '.join(w[s : s + 12])} {prose(r, 15)}"]
    bench = spark.createDataFrame([(7, item), (8, item)], "item_id long, text string")
    df = docs_of(spark, texts)
    want = leaks_brute({7: item, 8: item}, texts)
    got = {x["doc_id"]: {y["item"]: y["distance"] for y in x["items"]} for x in decontam.matches(df, bench).collect()}
    assert got == want and all(want[d] for d in range(len(texts)) if d % 3 < 2)
    assert {x["doc_id"] for x in decontam.clean(df, bench).collect()} == {d for d in want if not want[d]}


@settings(max_examples=60, deadline=None)
@given(st.lists(st.sampled_from(["a", "ab", "abc", "b", "ca", "aab"]), min_size=3, max_size=14), st.lists(st.sampled_from(["a", "ab", "abc", "b", "ca", "aab", "cab"]), max_size=30), st.integers(0, 25))
def test_matcher_equals_every_window(item, text, percent):
    """Words of few letters: many false tiles and many ways to edit."""
    m = decontam.Matcher([(1, " ".join(item))], 6, percent, 1)
    inside, want = f" {' '.join(text)} ", {}
    for s in range(max(1, len(item) - 5)):
        x = " ".join(item[s : s + 6])
        e = least_edits(f" {x} ", inside)
        if e <= percent * len(x) // 100:
            want[1] = min(e, want.get(1, e))
    assert m.match(inside) == want


# --- WARC ---------------------------------------------------------------------------------------------------------


@pytest.mark.parametrize("split", [200, 5000, 8 << 20])
def test_warc_round_trip_at_any_split(spark, split):
    r = rng(5)
    html = [None, "", "short", "short", "x" * 100, "x" * 100, "x" * 99, "x" * 99, prose(r, 3000), prose(r, 50), "ä" * 60, "ä" * 60, "WARC/1.1\r\n\r\n"]
    df = spark.createDataFrame([(20 - i, None if i == 3 else f"http://a/{i}\r\nEvil: 1", h, "clash") for i, h in enumerate(html)], "page_id long, url string, html string, digest string")
    scratch = Scratch(spark, "warc-test")
    files = scratch.store(warc.write(df, scratch.path("archives")), "files")
    rows = [r.asDict() for r in warc.read(spark, files, split).collect()]
    assert len(rows) == len(html) and sum(r["records"] for r in files.collect()) == len(html)
    first = {}
    for i in range(len(html) - 1, -1, -1):
        if len((html[i] or "").encode()) >= 100:
            first.setdefault(html[i], 20 - i)
    for row in rows:
        page = int(row["record_id"][10:-1])
        b = (html[20 - page] or "").encode()
        revisit = len(b) >= 100 and first[html[20 - page]] != page
        assert row["payload_bytes"] == len(b) and row["payload_digest"] == hashlib.sha256(b).hexdigest()
        assert row["record_type"] == ("revisit" if revisit else "response")
        assert row["payload"] == (None if revisit else b)
        assert row["refers_to"] == (f"<urn:page:{first[html[20 - page]]}>" if revisit else None)
    assert warc.round_trip(df.limit(0)).count() == 0


def test_warc_reader_skips_false_magic(tmp_path):
    good = warc.record("response", 1, "http://a", b"payload" * 40, "d", 280, None, "2024-01-01T00:00:00Z")
    path = tmp_path / "x.warc.gz"
    path.write_bytes(warc.MAGIC + b"junk" + good + warc.MAGIC * 3 + good[:-9] + good)
    got = list(warc.read_range(f"file://{path}", 0, path.stat().st_size))
    assert [o for o, _, _ in got] == [7, 7 + len(good) + 9 + len(good) - 9]


# --- near duplicates ----------------------------------------------------------------------------------------------


def near_brute(texts, words, percent):
    sets = []
    for t in texts:
        w = (t or "").encode().translate(neardup._LOWER_BYTES).split()
        sets.append({b" ".join(w[i : i + words]) for i in range(len(w) - words + 1)} if len(w) >= words else {b" ".join(w)} if w else set())
    comp = list(range(len(texts)))
    for i in range(len(texts)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if both and 100 * both >= percent * (len(sets[i]) + len(sets[j]) - both):
                a, b = comp[i], comp[j]
                comp = [min(a, b) if c in (a, b) else c for c in comp]
    return {i: (len(sets[i]), comp[i], comp[i] == i) for i in range(len(texts))}


def changed(r, text, n):
    w = text.split(" ")
    for i in r.choice(len(w), n, replace=False):
        w[i] = "new" + str(r.integers(10**6))
    return " ".join(w)


def near_texts(r, copies):
    base = [prose(r, n) for n in (40, 120, 300, 90)]
    out = [None, "", " \n\t", "one", "ONE", "two words", "two\u00a0words", "two  words"]
    for b in base:
        out += [b, b.upper(), b.replace(" ", "\n")] + [changed(r, b, k) for k in (1, 1, 2, 3, 6) for _ in range(copies)]
    return out + [prose(r, 70) for _ in range(10)] + [prose(r, 20_000)]


@pytest.mark.parametrize("block", [1500, 6])
def test_near_duplicates_equal_brute_force(spark, block):
    """block=6 makes families of several blocks: the cross-block steps must lose no link."""
    texts = near_texts(rng(6), 5)
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"], r["kept"]) for r in neardup.near_duplicates(docs_of(spark, texts), 3, 85, block=block).collect()}
    assert got == near_brute(texts, 3, 85)


def test_near_duplicates_odd_tables(spark):
    df = spark.createDataFrame([(3, "a b c d e f", 1), (3, "a b c d e f", 2), (None, "a b c d e f", 3), (1, "A B C D E F", 4)], "doc_id long, text string, digest long")
    got = sorted((r["doc_id"] or -1, r["component_id"], r["kept"]) for r in neardup.near_duplicates(df).collect())
    assert got == [(-1, None, True), (1, 1, True), (3, 1, False), (3, 1, False)]
    assert neardup.near_duplicates(df.limit(0)).count() == 0


# --- repeats ------------------------------------------------------------------------------------------------------


def repeat_brute(texts, n):
    data = [(t or "").encode() for t in texts]
    seen = {}
    for d in data:
        for i in range(len(d) - n + 1):
            seen[d[i : i + n]] = seen.get(d[i : i + n], 0) + 1
    out = {}
    for k, d in enumerate(data):
        gone = np.zeros(len(d) + 1, int)
        for i in range(len(d) - n + 1):
            if seen[d[i : i + n]] > 1:
                gone[i] += 1
                gone[i + n] -= 1
        m = np.cumsum(gone)[:-1] > 0
        runs = int((np.diff(np.concatenate([[0], m.astype(int)])) == 1).sum())
        out[k] = (len(d), int(m.sum()), runs, bytes(np.frombuffer(d, np.uint8)[~m]))
    return out


def repeat_texts(r):
    p, q = prose(r, 90), prose(r, 150)
    words = [prose(r, 100) for _ in range(12)]
    t = [None, "", "short", p, p, p[:399], words[0] + p + words[1], words[2] + p[5:] + words[3] + p[:-7], words[4] + q[:450] + words[5], q[100:] + words[6]]
    t += ["a" * 1500, "b" * 3000 + words[7], words[8] + "b" * 420, "ab" * 700, words[9] + "ab" * 250, words[10] + "é" * 300, "xé" + "é" * 260 + words[11], "c" * 400, "d" * 401]
    t += [words[0][:200] + p[:398] + words[1][:100]]
    return t


@pytest.mark.parametrize("most", [2000, 1])
def test_repeats_equal_brute_force(spark, most):
    """most=1: every q-gram counts as one with too many surroundings for a task."""
    texts = repeat_texts(rng(7))
    want = repeat_brute(texts, 400)
    got = {}
    for r in repeats.cut_repeats(docs_of(spark, texts), most=most).collect():
        b = (texts[r["doc_id"]] or "").encode()
        ends = [0, *(x for s in r["spans"] for x in (s["from"], s["to"])), len(b)]
        got[r["doc_id"]] = (r["n_bytes"], r["n_removed"], len(r["spans"]), b"".join(b[x:y] for x, y in zip(ends[::2], ends[1::2], strict=True)))
        if r["kept"] is not None:
            assert bytes(r["kept"]) == got[r["doc_id"]][3]
    assert got == want


@settings(max_examples=60, deadline=None)
@given(st.lists(st.text("ab", max_size=60), min_size=1, max_size=5), st.integers(9, 20))
def test_bucket_refinement_equals_counting(texts, n):
    data = [t.encode() for t in texts]
    text = repeats.byte_grams(np.frombuffer(b"".join(data), np.uint8))
    room = np.concatenate([np.arange(len(d), 0, -1) for d in data]) if len(text) else np.zeros(0, int)
    want, at, seen = [], 0, {}
    for d in data:
        for i in range(len(d) - n + 1):
            seen.setdefault(d[i : i + n], []).append(at + i)
        at += len(d)
    want = sorted(i for v in seen.values() if len(v) > 1 for i in v)
    assert repeats.repeated_starts(text, 8, room, n).tolist() == want


@settings(max_examples=30, deadline=None)
@given(st.binary(max_size=900), st.integers(0, 3))
def test_each_window_has_an_anchor_of_its_least_gram(data, kind):
    data = [data, data[:7] * 200, b"z" * 1500, data[:300] + b"q" * 900 + data[:300]][kind]
    symbols = np.frombuffer(data, np.uint8)
    at, h = repeats.anchors(symbols, repeats.Unit(False, 200))
    if len(data) < 200:
        assert not len(at)
        return
    g = repeats.gram_hashes(repeats._LETTER[symbols], 64)
    chosen = dict(zip(at.tolist(), h.tolist(), strict=True))
    for i in range(len(data) - 199):
        low = int(g[i : i + 137].min())
        assert any(chosen.get(p) == low for p in range(i, i + 137))


def test_repeats_query_equals_brute_force(spark, sf):
    """All columns of the query, on all documents."""
    texts = {x["doc_id"]: x["text"] for x in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    keys = list(texts)
    want = repeat_brute([texts[k] for k in keys], 400)
    counts: dict = {}
    words = {k: (texts[k] or "").encode().split() for k in keys}
    for w in words.values():
        for i in range(len(w) - 50):
            x = tuple(w[i : i + 51])
            counts[x] = counts.get(x, 0) + 1
    passage = {k: any(counts[tuple(w[i : i + 51])] > 1 for i in range(len(w) - 50)) for k, w in words.items()}
    got = {x["doc_id"]: x for x in queries.op9_suffix_array_repeats(spark, sf).collect()}
    assert set(got) == set(texts)
    for i, k in enumerate(keys):
        n, gone, runs, rest = want[i]
        x = got[k]
        assert (x["n_bytes"], x["n_removed"], x["n_spans"], x["kept_sha256"], x["repeats_passage"]) == (n, gone, runs, hashlib.sha256(rest).hexdigest(), passage[k])
    assert any(passage.values()) and not all(passage.values())


def test_repeats_odd_tables(spark):
    long = prose(rng(9), 200)
    df = spark.createDataFrame([(1, long, 5), (1, long, 6), (None, long[:500] + "x", 7), (None, "y" + long[300:800], 8)], "doc_id long, text string, digest long")
    rows = repeats.cut_repeats(df).collect()
    assert len(rows) == 4 and sorted(r["n_removed"] for r in rows) == [500, 500, len(long), len(long)]
    assert repeats.cut_repeats(df.limit(0)).count() == 0


# --- packing ------------------------------------------------------------------------------------------------------


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(1, 32), max_size=60))
def test_best_fit_equals_a_plain_one(lengths):
    windows, room = packing.Windows(32), {}
    for n in sorted(lengths, reverse=True):
        number, offset = windows.put(n)
        fits = [r for r in room.values() if r >= n]
        r = min(fits) if fits else 32
        assert 32 - offset == r  # the tightest open window, or a new one
        assert room[number] == r if fits else number == len(room)
        room[number] = r - n
    assert windows.made == len(room)


def test_packing_loses_no_id(spark):
    from tokenizers import Tokenizer

    r = rng(10)
    texts = [None, "", "Hello, World's 42 <|endoftext|> don't", "ÀÉ ñandú ß ﬁ \u0130 e\u0301 \u2028x\x85y 漢字", prose(r, 3000), "tab\tnew\nline"] + [prose(r, int(n)) for n in r.integers(1, 700, 60)]
    tok = Tokenizer.from_file(queries.tokenizer_path())
    want = {i: [*tok.encode(t or "", add_special_tokens=False).ids, 2] for i, t in enumerate(texts)}
    packed = packing.pack(docs_of(spark, texts), queries.tokenizer_path(), shards=2)
    rows = packed.collect()
    got = {}
    for x in sorted(rows, key=lambda x: (x["doc_id"], x["start"])):
        ids = np.frombuffer(x["ids"], "<u4").tolist()
        assert x["start"] == len(got.setdefault(x["doc_id"], [])) and x["length"] == len(ids) and x["doc_tokens"] == len(want[x["doc_id"]])
        got[x["doc_id"]] += ids
    assert got == want
    seqs = {}
    for x in rows:
        seqs.setdefault(x["sequence_id"], []).append((x["offset"], x["length"]))
    for parts in seqs.values():
        at = 0
        for o, n in sorted(parts):
            assert o == at
            at += n
        assert at <= 4096
    p = packing.padding(packed).first()
    assert p["sequences"] == len(seqs) and p["ids"] == sum(map(len, want.values()))
    assert packing.pack(docs_of(spark, []), queries.tokenizer_path()).count() == 0


def test_packing_query_at_any_number_of_partitions(spark, sf):
    """Little padding whatever the session's partitions, equal rows when it runs again, and each id once."""
    from tokenizers import Tokenizer

    tok, runs, was = Tokenizer.from_file(queries.tokenizer_path()), [], spark.conf.get("spark.sql.shuffle.partitions")
    texts = {x["doc_id"]: x["text"] for x in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    ids = {k: np.array([*tok.encode(t or "", add_special_tokens=False).ids, 2], "<u4") for k, t in texts.items()}
    try:
        for n in (8, 200, 211):
            spark.conf.set("spark.sql.shuffle.partitions", str(n))
            runs.append(sorted(tuple(x.asDict().values()) for x in queries.op8_packing(spark, sf).collect()))
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", was)
    assert runs[0] == runs[1] == runs[2]
    ends, filled = {}, {}
    for doc, start, n, crc, tokens, seq, offset in runs[0]:
        assert start == ends.get(doc, 0) and tokens == len(ids[doc]) and zlib.crc32(ids[doc][start : start + n].tobytes()) == crc
        ends[doc] = start + n
        filled.setdefault(seq, []).append((offset, n))
    assert ends == {k: len(x) for k, x in ids.items()}
    for parts in filled.values():
        parts.sort()
        assert [o for o, _ in parts] == [sum(n for _, n in parts[:k]) for k in range(len(parts))] and sum(n for _, n in parts) <= 4096
    assert len(filled) <= -(-sum(map(len, ids.values())) // 4096) * 1.03 + 1


def test_packing_odd_columns_and_repeated_rows(spark):
    """Columns of the caller with the names of the result, rows that repeat, a null id and a long text."""
    long = "word " * 90_000
    df = spark.createDataFrame([(1, "a b", 7, "x"), (1, "a b", 7, "x"), (None, None, 1, "y"), (2, long, 0, "z")], "doc_id long, text string, length int, sequence_id string")
    rows = packing.pack(df, queries.tokenizer_path()).collect()
    assert sorted((x["doc_id"] or -1, x["length"]) for x in rows if x["doc_id"] != 2) == [(-1, 1), (1, 3), (1, 3)]
    assert sum(x["length"] for x in rows if x["doc_id"] == 2) == 90_001


def test_word_tokens_slice_by_slice():
    w = packing.WordTokens(queries.tokenizer_path(), slice_chars=7)
    r = rng(12)
    alphabet = list("abXY'st 01.,_|>\n\t \r  Éñé\u0301漢\u00a0\u2003")
    for _ in range(600):
        t = "".join(r.choice(alphabet, int(r.integers(0, 60)))) + r.choice(["", "<|endoftext|> x", " <|startoftext|>"])
        assert w.ids(t) == np.array(w.tok.encode(t, add_special_tokens=False).ids, "<u4").tobytes(), t


def test_word_tokens_on_both_ways():
    w = packing.word_tokens(queries.tokenizer_path())
    r = rng(11)
    alphabet = list("abcXYZ'stredm 019.,!?-_|>\n\tàÉñß¿÷×ªµ²½<İéﬁ😀\u00a0")
    for _ in range(1500):
        t = "".join(r.choice(alphabet, int(r.integers(0, 25))))
        assert w.ids(t) == np.array(w.tok.encode(t, add_special_tokens=False).ids, "<u4").tobytes(), t


# --- classifiers --------------------------------------------------------------------------------------------------


def labelled(spark, n=260):
    r = rng(12)
    rows = []
    for i in range(n):
        bad = i % 4 == 0
        t = prose(r, int(r.integers(20, 120)))
        rows.append((i, t + (" nasty" + WORDS[r.integers(20)] + " stuff" if bad else ""), "en" if i % 2 else "fr", int(bad)))
    docs = spark.createDataFrame([x[:3] for x in rows], "doc_id long, text string, lang string")
    return docs, spark.createDataFrame([(x[0], x[3]) for x in rows], "doc_id long, toxic int"), {x[0]: x[3] for x in rows}


def test_toxicity_learns_and_scores_odd_rows(spark):
    docs, labels, truth = labelled(spark)
    net = toxicity.train(docs, labels.where("doc_id % 5 <> 0"))
    got = {r["doc_id"]: r for r in toxicity.score(docs, net).collect()}
    held = [i for i in truth if i % 5 == 0]
    assert sum(got[i]["predicted"] == truth[i] for i in held) >= 0.9 * len(held)
    odd = spark.createDataFrame([(1, None, None, "x"), (2, "", "zz", "y"), (2, "", "zz", "y"), (None, "a" * 200_000, "en", "z")], "doc_id long, text string, lang string, score string")
    rows = toxicity.score(odd, net).collect()
    assert len(rows) == 4 and all(0 <= r["score"] <= 1 for r in rows)
    assert toxicity.score(docs.limit(0), net).count() == 0
    assert toxicity.train(docs, labels.limit(0)).thresholds == {}
    long = np.tile(np.arange(3, dtype=np.int32), (9000, 1))
    a, b = net.pooled(long), net.pooled(long, block=100_000)
    assert np.allclose(a[0], b[0], atol=1e-5)


def test_best_cut():
    assert 1 < toxicity.best_cut(np.array([0.0, 1, 3, 4]), np.array([0, 0, 1, 1])) < 3
    assert toxicity.best_cut(np.array([1.0]), np.array([1])) == 0


def test_ordinal_regression_has_ordered_grades(spark):
    r = rng(13)
    kinds = ["poor", "fair", "good", "great"]
    rows = [(i, " ".join([kinds[i % 4] + str(r.integers(3))] * 3 + [prose(r, 20)]), i % 4 + 1) for i in range(240)]
    docs = spark.createDataFrame([x[:2] for x in rows], "doc_id long, text string")
    model = quality.train(docs, spark.createDataFrame([(x[0], x[2]) for x in rows] + [(999, None)], "doc_id long, quality int"))
    assert (np.diff(model.thresholds) > 0).all() and model.grades == [1, 2, 3, 4]
    got = {r["doc_id"]: r for r in quality.grade(docs, model, tail=3).collect()}
    mean = [np.mean([got[i]["expected_grade"] for i in range(g, 240, 4)]) for g in range(4)]
    assert mean == sorted(mean) and mean[3] - mean[0] > 1
    assert np.mean([got[i]["selected"] == (i % 4 >= 2) for i in range(240)]) > 0.9
    p = model.cumulative(np.array([-3.0, 0.0, 3.0]))
    assert (np.diff(p, axis=1) >= 0).all() and np.allclose(p[:, -1], 1)
    odd = spark.createDataFrame([(1, None, "x"), (2, "", "y")], "doc_id long, text string, selected string")
    assert len(quality.grade(odd, model).collect()) == 2 and quality.grade(odd.limit(0), model).count() == 0
    flat = quality.train(docs, spark.createDataFrame([(1, 2)], "doc_id long, quality int"))
    assert quality.grade(docs, flat).where("expected_grade <> 2").count() == 0


def test_too_many_grades_are_refused(spark):
    docs = docs_of(spark, [f"text {i}" for i in range(65)])
    with pytest.raises(ValueError, match="more than 64"):
        quality.train(docs, docs.selectExpr("doc_id", "doc_id as quality"))
