"""Decontamination, mixing, Jaccard join and URL filters against brute force."""

import itertools
import math
import random
import re
from collections import defaultdict

import duckdb
import numpy as np
import pytest

from dedupcap.llm import components, decontamination, jaccard_join, listing, mixing, queries, url_filters


def plain_components(edges, nodes):
    parent = {n: n for n in nodes}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in edges:
        x, y = root(a), root(b)
        parent[max(x, y)] = min(x, y)
    return {n: root(n) for n in nodes}


def test_components(spark):
    r = random.Random(3)
    edges = [(k, k + 1) for k in range(200, 260)] + [(0, k) for k in range(1, 60)] + [(r.randrange(300, 400), r.randrange(300, 400)) for _ in range(60)] + [(5, 5)]
    got = {x.node: x.component for x in components.connected_components(spark.createDataFrame(edges, "x long, y long")).collect()}
    want = plain_components(edges, {n for e in edges if e[0] != e[1] for n in e})
    assert got == want
    assert components.connected_components(spark.createDataFrame([], "x string, y string")).count() == 0


# --- Jaccard join ---------------------------------------------------------------------------


def plain_jaccard(rows, width, percent):
    sets = {}
    for i, t in rows:
        w = (t or "").encode().lower().split()
        sets[i] = {tuple(w[k : k + width]) for k in range(max(1, len(w) - width + 1))} if w else set()
    inverted = defaultdict(list)
    for i in sets:
        for s in sets[i]:
            inverted[s].append(i)
    edges = []
    for i in sets:
        common = defaultdict(int)
        for s in sets[i]:
            for j in inverted[s]:
                common[j] += j > i
        edges += [(i, j) for j, n in common.items() if n and 100 * n >= percent * (len(sets[i]) + len(sets[j]) - n)]
    comp = plain_components(edges, sets)
    return {i: (len(sets[i]), comp[i]) for i in sets}


def family(seed, n, words, edits):
    """Near copies of one text, each with a few edits, and chains of edits."""
    r = random.Random(seed)
    base = [f"w{r.randrange(5000)}" for _ in range(words)]
    out, now = [], list(base)
    for k in range(n):
        if k % 7 == 0:
            now = list(base)
        for _ in range(r.randrange(edits + 1)):
            now[r.randrange(len(now))] = f"x{r.randrange(10**6)}"
        out.append(" ".join(now))
    return out


@pytest.mark.parametrize("width, percent", [(3, 90), (5, 80)])
def test_jaccard_against_brute_force(spark, width, percent):
    texts = [t for s, (n, w, e) in enumerate([(60, 150, 2), (40, 40, 1), (30, 12, 1), (10, 1500, 30), (40, 300, 12)]) for t in family(s, n, w, e)]
    texts += ["", None, "  \n", "one", "One", "one two", "ONE two", texts[0], texts[0].upper()]
    rows = list(enumerate(texts))
    df = spark.createDataFrame([(i, t, i) for i, t in rows], "doc_id long, text string, rep int")
    for tile in (8, 512):
        got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard_join.jaccard_components(df, width=width, percent=percent, tile=tile).collect()}
        assert got == plain_jaccard(rows, width, percent)


def test_every_linked_pair_meets_in_a_file():
    r = np.random.default_rng(5)
    for percent in (80, 90):
        for n in [*range(2, 60), 150, 900]:
            a = np.unique(r.integers(0, 2**63, n).astype(np.uint64))
            worst = [a]
            for size in range(math.ceil(n * percent / 100), n + 1):  # subsets and supersets that still link
                worst.append(np.sort(r.permutation(a)[:size]))
            for b in worst:
                if jaccard_join.linked(a, b, percent):
                    both = np.intersect1d(jaccard_join.file_keys(a, percent), jaccard_join.file_keys(b, percent))
                    assert jaccard_join.band_of(min(len(a), len(b)), percent) in both & 255  # a file of the smaller set's band


def test_blocks_round_trip():
    f = np.sort(np.random.default_rng(1).integers(0, 2**63, 1000).astype(np.uint64))
    i = np.arange(1000, dtype=np.int64) * 7919
    x, y = jaccard_join.unpack(jaccard_join.pack(f, i))
    assert (x == f).all() and (y == i).all()


def test_bitmaps_bound_the_overlap():
    r = np.random.default_rng(2)
    for _ in range(50):
        pool = r.integers(0, 2**63, 80).astype(np.uint64)
        a, b = (np.unique(r.choice(pool, 50)) for _ in "ab")
        x, y = jaccard_join.bitmap(a, 4), jaccard_join.bitmap(b, 4)
        most = min(len(a) - np.bitwise_count(x & ~y).sum(), len(b) - np.bitwise_count(~x & y).sum())
        assert most >= len(np.intersect1d(a, b))


def test_jaccard_edge_cases(spark):
    df = spark.createDataFrame([(1, "a b c d e f"), (1, "a b c d e f"), (None, "a b c d e f"), (2, "A B c d e f"), (3, None)], "doc_id long, text string")
    got = sorted((r.doc_id is None, r.doc_id or 0, r.n_shingles, r.component_id) for r in jaccard_join.jaccard_components(df).collect())
    assert [g[:3] for g in got] == [(False, 1, 4), (False, 1, 4), (False, 2, 4), (False, 3, 0), (True, 0, 4)]
    assert [g[3] for g in got] == [1, 1, 1, 3, None]
    assert jaccard_join.jaccard_components(df.where("false")).count() == 0
    kept = jaccard_join.one_of_each(df).collect()
    assert sorted((r.doc_id is None, r.doc_id or 0) for r in kept) == [(False, 1), (False, 3), (True, 0)]


def test_one_id_on_many_rows(spark):
    """Rows of one id go or stay together; equal texts of an id count once, by the least of all columns."""
    a, b, c = "a b c d e f g h", "one two three four five six", "p q r s t u v"
    rows = [(5, a, "x"), (5, b, "x"), (5, a, "y"), (6, a, "z"), (7, b, "z"), (8, c, "z"), (8, c, "z"), (9, None, "z"), (9, None, "z"), (None, a, "z"), (None, a, "z"), (10, "", "z")]
    df = spark.createDataFrame(rows, "doc_id long, text string, _listed string")
    kept = sorted(map(tuple, jaccard_join.one_of_each(df).collect()), key=str)
    assert kept == sorted([(5, a, "x"), (5, b, "x"), (8, c, "z"), (9, None, "z"), (None, a, "z"), (None, a, "z"), (10, "", "z")], key=str)
    assert jaccard_join.one_of_each(df.where("false")).count() == 0


def test_lists_of_keys(spark):
    """The broadcast list and the bitmap give the same rows, null keys and clashing names included."""
    rows = [(k % 97 if k % 13 else None, f"t{k}", k) for k in range(3000)]
    df = spark.createDataFrame(rows, "id long, _flag string, _place long").repartition(5)
    for listed in ([k for k in range(0, 97, 5)], [1, None], []):
        keys = spark.createDataFrame([(k,) for k in listed], "k long")
        for most in (0, 10**6):
            out = sorted(map(tuple, listing.without(df, df.id, keys, most).collect()), key=str)
            assert out == sorted((r for r in rows if r[0] not in listed), key=str)
            assert listing.only(df, df.id, keys, most).count() == len(rows) - len(out)
    few = spark.createDataFrame([(k, -k) for k in range(50)], "id long, v long")
    assert sorted(map(tuple, listing.lookup(df, few, ["id"], most=0).collect()), key=str) == sorted(map(tuple, listing.lookup(df, few, ["id"]).collect()), key=str)


# --- decontamination ------------------------------------------------------------------------


def plain_overlaps(docs, items):
    """Any alignment with a good stretch, by trying all of them."""
    tok = lambda t: re.findall(r"[^\W_]+", (t or "").lower())
    out = set()
    for d, t in docs:
        a = tok(t)
        for i, u in items:
            b = tok(u)
            w = min(13, len(b))
            for at in range(-len(b), len(a)):
                same = [0 <= at + k < len(a) and a[at + k] == b[k] for k in range(len(b))]
                if any(sum(same[s : s + w]) >= 0.8 * w for s in range(len(b) - w + 1)):
                    out.add((d, i))
    return out


def test_planted_passages(spark):
    r = random.Random(11)
    word = lambda: f"w{r.randrange(300)}"
    items = [(k, " ".join(word() for _ in range(30))) for k in range(6)]
    docs = []
    for k in range(60):
        body = [word() for _ in range(80)]
        if k % 3 == 0:
            passage = items[k % 6][1].split()
            if k % 2:
                for p in range(4, 30, 10):  # every tenth token replaced
                    passage[p] = "changed"
            body[20:20] = passage
        docs.append((k, " ".join(body).upper() if k % 4 == 0 else ", ".join(body)))
    docs += [(100, None), (101, ""), (102, items[0][1]), (102, items[0][1])]
    d, i = spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame([*items, (50, "too short"), (51, None)], "item_id long, text string")
    want = plain_overlaps(docs, items)
    for part in (10**6, 60):
        got = [(r.doc_id, r.item_id) for r in decontamination.find_overlaps(d, i, part=part).collect()]
        assert len(got) == len(set(got)) and set(got) == want
    kept = {r.doc_id for r in decontamination.without_overlaps(d, i).collect()}
    assert kept == {x for x, _ in docs} - {x for x, _ in want}
    assert decontamination.find_overlaps(d.where("false"), i).count() == 0 == decontamination.find_overlaps(d, i.where("false")).count()


def test_rows_are_removed_one_by_one(spark):
    """Rows without an id, or with one that repeats, are judged by their own text; other columns are kept."""
    item, clean = " ".join(f"q{k}" for k in range(20)), "nothing of the kind is to be found in here"
    rows = [(None, f"x {item} y", 1), (None, clean, 2), (7, f"{item}", 3), (7, clean, 4), (8, None, 5), (9, "", 6), (9, "", 7)]
    df = spark.createDataFrame(rows, "doc_id long, text string, row int")
    items = spark.createDataFrame([(1, item), (1, item), (None, clean.replace("here", "there") + " z" * 20)], "item_id long, text string")
    assert sorted(r.row for r in decontamination.without_overlaps(df, items.where("item_id = 1")).collect()) == [2, 4, 5, 6, 7]
    found = {(r.doc_id, r.item_id): (r.n_matched, r.n_item_tokens) for r in decontamination.find_overlaps(df, items).collect()}
    assert found[(7, 1)] == (20, 20) and found[(None, 1)] == (20, 20) and not any(d in (8, 9) for d, _ in found)


def test_what_is_broadcast_grows_with_the_tokens(spark):
    """A long item's keys do not carry its tokens."""
    text = " ".join(f"w{k}" for k in range(4000))
    df, items = spark.createDataFrame([(1, text)], "doc_id long, text string"), spark.createDataFrame([(1, text), (2, text + " more")], "item_id long, text string")
    out = decontamination.find_overlaps(df, items)
    assert {(r.item_id, r.n_matched, r.n_item_tokens) for r in out.collect()} == {(1, 4000, 4000), (2, 4000, 4001)}


def test_precision_on_documents(spark, small):
    """Every reported pair of the given tables is an overlap by brute force, and none is missing."""
    docs = [(r.doc_id, r.text) for r in spark.read.parquet(f"{small}/documents.parquet").collect()][:60]
    items = [(r.item_id, r.text) for r in spark.read.parquet(f"{small}/benchmark.parquet").collect()][:12]
    docs += [(10_000 + k, f"{docs[k][1]} {items[k][1]}") for k in range(5)]
    d, i = spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")
    short = [(x, t) for x, t in docs if len(t or "") < 3000]
    want = plain_overlaps(short, items)
    got = {(r.doc_id, r.item_id) for r in decontamination.find_overlaps(d, i).collect()}
    assert {p for p in got if p[0] in dict(short)} == want


def test_every_accepted_copy_is_seeded():
    for n in range(1, 14):
        masks = [[k for k, c in enumerate(m) if c == "1"] for m in decontamination.masks_for(n)]
        for wrong in range(n + 1):
            if n - wrong >= 0.8 * n:
                for out in itertools.combinations(range(n), wrong):
                    assert any(at + m[-1] < n and not any(at + k in out for k in m) for m in masks for at in range(n)), (n, out)


def test_short_items_and_replaced_tokens(spark):
    items = [(n, " ".join(f"i{n}x{k}" for k in range(n))) for n in range(1, 15)]
    docs = []
    for n, text in items:
        for wrong in range(1 + n // 5):
            for out in list(itertools.combinations(range(n), wrong))[:: 1 + 2 * (wrong > 1)]:
                docs.append((len(docs), " ".join("changed" if k in out else t for k, t in enumerate(text.split()))))
        docs += [(len(docs), " ".join(text.split()[1:])), (len(docs) + 1, "before " + " ".join(text.split()[:-2]))]
    d, i = spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")
    assert {(r.doc_id, r.item_id) for r in decontamination.find_overlaps(d, i).collect()} == plain_overlaps(docs, items)


def test_contaminated_documents(spark, small):
    docs = [(r.doc_id, r.text) for r in spark.read.parquet(f"{small}/documents.parquet").collect()]
    items = [(r.item_id, r.text) for r in spark.read.parquet(f"{small}/benchmark.parquet").collect()]
    held = {(d, i) for d, t in docs for i, u in items if u.lower() in t.lower()}
    got = {(r.doc_id, r.item_id) for r in queries.op1_decontamination(spark, small).collect()}
    assert held <= got


# --- mixing ---------------------------------------------------------------------------------


def plain_targets(sizes):
    names = sorted(sizes, key=lambda s: (s is None, s or ""))
    weight = {s: (3, 1, 2)[k % 3] for k, s in enumerate(names)}
    left, capped = 1.5 * sum(sizes.values()), {}
    while True:
        free = [s for s in names if s not in capped]
        total = sum(weight[s] for s in free)
        share = {s: (left - sum(capped.values())) * weight[s] / total for s in free} if free else {}
        over = [s for s in free if share[s] > 2 * sizes[s]]
        if not over:
            return capped | share
        capped |= {s: 2.0 * sizes[s] for s in over}


def test_mix(spark, small):
    docs = {r.doc_id: r for r in spark.read.parquet(f"{small}/documents.parquet").collect()}
    rows = queries.op3_source_mix(spark, small).toPandas()
    assert sorted(rows.doc_id) == sorted(docs)
    count = lambda t: len(re.findall(r"[^\x20\x09-\x0D]+", t or ""))
    rows["source"] = rows.doc_id.map(lambda i: docs[i].source)
    assert (rows["size"] == rows.doc_id.map(lambda i: count(docs[i].text))).all() and (rows.taken <= 2 * rows["size"]).all()
    want = plain_targets(rows.groupby("source")["size"].sum().to_dict())
    for s, g in rows.groupby("source"):
        assert g.target.iloc[0] == pytest.approx(want[s], rel=1e-9) and abs(g.taken.sum() - want[s]) <= 48
    again = queries.op3_source_mix(spark, small).toPandas()
    assert rows.set_index("doc_id").taken.sort_index().equals(again.set_index("doc_id").taken.sort_index())


def test_apportionment(spark):
    votes = {"a": 53000.0, "b": 24000.0, "c": 23000.0, "d": 500.0, "e": 0.0}
    for seats in (1, 3, 7, 40, 1000):
        df = spark.createDataFrame([(k, v, seats) for k, v in votes.items()], "k string, v double, n long")
        got = {r.k: r.s for r in mixing.apportion(df, [], ["k"], "v", "n", "s").collect()}
        best = sorted(((v / (2 * j + 1), k) for k, v in votes.items() if v for j in range(seats)), reverse=True)[:seats]
        assert got == {k: sum(x == k for _, x in best) for k in votes}


def test_mix_edge_cases(spark):
    rows = [(1, None, None), (2, "", None), (3, "a b c " * 50, None), (3, "a b c " * 50, None), (None, "x " * 100, "s"), (5, "y " * 9000, "s"), (6, "z", "t")]
    df = spark.createDataFrame([(*r, 9, 9) for r in rows], "doc_id long, text string, source string, size int, target int")
    got = mixing.mix(df).collect()
    assert len(got) == len(rows) and all(0 <= r.taken <= 2 * r.size for r in got)
    assert mixing.mix(df.where("false")).count() == 0


# --- url filters ----------------------------------------------------------------------------


def page(url, html="<html></html>"):
    return url, html


def test_rules_and_aliases(spark):
    link = lambda u: f'<html><head><link href="{u}" rel="canonical"></head></html>'
    away = lambda u: f'<meta http-equiv="refresh" content="0; url={u}">'
    rows = [
        page("http://Example.com/en/1"), page("https://www.example.com/en/1"), page("http://a.example.com/de/1"), page("http://x.net/es/1?q"), page("http://x.net/en/1"),
        page("http://b.org/1", link("http://x.net/es/9")), page("http://b.org/2", away("http://b.org/1")), page("http://b.org/3", link("/1")), page("http://c.org/1"),
        page("http://d.org/1", link("http://x.net/fr/1")), page("http://d.org/2", link("http://d.org/1")), page("http://good.com/", link("http://d.org/2")),
        page(None), page("no scheme"), page("http://net/fr/"), page("http://com"), page("x://y.net/fr/2#f"), page("http://m.b.org/2.html?utm_source=z"),
    ]
    df = spark.createDataFrame([(k, *r, "v") for k, r in enumerate(rows)], "page_id long, url string, html string, verdict string")
    df.createOrReplaceTempView("p")
    got = {r.page_id: (r.host, r.path, r.rule, r.verdict) for r in url_filters.filter_urls(df).collect()}
    assert got[0] == ("example.com", "/en/1", "example.com/en/", "block") and got[1][2:] == ("www.example.com/en/", "allow") and got[2][2:] == ("com/", "allow")
    assert got[3][2:] == ("net/es/", "block") and got[4][2:] == (None, "allow")
    assert [got[k][3] for k in (5, 6, 7, 8)] == ["block", "block", "block", "allow"]  # x.net/es/9 is blocked, held or not
    assert got[12] == ("", "", None, "allow") == got[13] and got[14][2] == "net/fr/" and got[15][1:] == ("", None, "allow") and got[16][3] == "block"
    assert [got[k][3] for k in (9, 10)] == ["allow", "allow"]  # an allowed page is among their aliases
    assert got[17][3] == "allow"  # looks like b.org/2, but no link says so
    assert url_filters.filter_urls(df.where("false")).count() == 0


def test_urls_are_not_joined_by_their_looks(spark):
    rows = [(1, "http://shop.net/es", ""), (2, "http://m.shop.net/es", ""), (3, "http://shop.net/es/", ""), (4, "http://www.shop.net/es/", None), (5, "http://shop.net/es/index.html", ""), (6, "https://m.shop.net/es#x", "<link href='HTTP://Shop.net/es/?a=1&amp;b=2#f' rel=canonical>"), (7, "http://shop.net/es/?a=1&b=2", "")]
    got = {r.page_id: r.verdict for r in url_filters.filter_urls(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert got == {1: "allow", 2: "allow", 3: "block", 4: "block", 5: "block", 6: "block", 7: "block"}


def test_url_twin_on_links(spark):
    """Random pages with links of all kinds: the operator and its SQL agree."""
    r = random.Random(8)
    paths = ["", "/", "/es/1", "/fr/x/y", "/en/1", "/n/o", "/n/p/"]
    rows = []
    for k in range(400):
        g = r.randrange(60)
        hosts = [f"a{g}.net", f"b{g}.org", f"c{g}.org", f"d{g}.org"] + ["www.example.com"] * (g < 9)
        goals = ["../q", "x.html", "?p=2", "/es/1", f"//b{g}.org/n/o", f"http://c{g}.org/n/o?x=1&amp;y=2", "#here", "mailto:a@b", "./..", f"HTTP://A{g}.net/fr/x/y", "/r?u=http://a.net/es/1", ".", "a/./b/../.."]
        tags = [r.choice([f"<link rel=canonical href={x}>", f'<link  href="{x}"  rel="canonical nofollow">', f"<meta content='0; url={x}' http-equiv=refresh>", f"<link rel=icon href={x}>"]) for x in r.sample(goals, r.randrange(3))]
        rows.append((k, None if k == 7 else f"{r.choice(['http', 'HTTPS'])}://{r.choice(hosts)}{r.choice(paths)}{r.choice(['', '?p=2', '#z'])}" if k % 50 else "nothing", " ".join(tags) if k % 9 else None))
    df = spark.createDataFrame(rows, "page_id long, url string, html string")
    con = duckdb.connect()
    pages = df.toPandas()  # noqa: F841  read by DuckDB
    con.execute("CREATE TABLE pages AS SELECT * FROM pages")
    want = con.execute(queries.oracle_sql()["op10_url_filter"]).fetchall()
    got = [tuple(x) for x in url_filters.filter_urls(df).collect()]
    assert sorted(got, key=str) == sorted(want, key=str) and len({g[4] for g in got if g[3] is None}) == 2


def test_targets_are_resolved(spark):
    here = "http://a.org/x/y.html?k=1"
    cases = {
        "b.html": "http://a.org/x/b.html", "../b": "http://a.org/b", "./b/../c?q=../d": "http://a.org/x/c?q=../d", "../../../b": "http://a.org/b", "?p=2": "http://a.org/x/y.html?p=2", "//c.org/p": "http://c.org/p",
        "/r?u=http://x": "http://a.org/r?u=http://x", "/s/../t": "http://a.org/t", "..": "http://a.org/", ".": "http://a.org/x/", "https://d.org/e": "https://d.org/e", "mailto:me@a.org": None, "#top": None,
    }
    df = spark.createDataFrame([(t, here) for t in cases], "t string, u string")
    assert {r.t: r.to for r in df.select("t", url_filters.resolved(df.t, df.u).alias("to")).collect()} == cases
    bare = spark.createDataFrame([("b", "http://a.org"), ("?p", "http://a.org")], "t string, u string")
    assert [r.to for r in bare.select(url_filters.resolved(bare.t, bare.u).alias("to")).collect()] == ["http://a.org/b", "http://a.org?p"]


def test_all_links_of_a_page_count(spark):
    html = "<link rel=canonical href=/own><meta content='0; url=b.html' http-equiv=\"refresh\"><link href='//c.org/p' rel='canonical'><meta http-equiv=refresh content='1;URL=?p=2'>"
    df = spark.createDataFrame([("http://a.org/x/y", html), ("http://a.org/z", "<a href=/no>"), ("http://a.org/n", None)], "url string, html string")
    assert {(r.a, r.b) for r in url_filters.links(df, "url", "html").collect()} == {("http://a.org/x/y", f"http://{b}") for b in ("a.org/own", "a.org/x/b.html", "c.org/p", "a.org/x/y?p=2")}
    pages = spark.createDataFrame([(1, "http://b.org/f/1", "<meta content='0; url=2' http-equiv=refresh>"), (2, "http://b.org/f/2", "<link rel=canonical href='//y.net/es/1'>"), (3, "http://y.net/es/1", "")], "page_id long, url string, html string")
    assert {r.page_id: r.verdict for r in url_filters.filter_urls(pages).collect()} == {1: "block", 2: "block", 3: "block"}


@pytest.mark.parametrize("name", sorted(queries.oracle_sql()))
def test_twins(spark, small, same_rows, name):
    con = duckdb.connect()
    for t in ("documents", "pages"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{small}/{t}.parquet'")
    got, want = queries.queries()[name](spark, small).toPandas(), con.execute(queries.oracle_sql()[name]).df()
    assert same_rows(got) == same_rows(want)


# --- pipeline -------------------------------------------------------------------------------


def test_pipeline(spark):
    corpus = pytest.importorskip("corpus_pipeline")
    sf = "/root/testdata/sf0.01"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    kept = docs
    for name, stage in corpus.STAGES:
        before, kept = kept, stage(spark, kept, sf).persist()
        assert kept.count() <= before.count()
        if name == "near_duplicates":
            rows = [(r.doc_id, r.text) for r in before.collect()]
            want = {i for i, (_, c) in plain_jaccard(rows, 5, 80).items() if i == c}
            assert {r.doc_id for r in kept.collect()} == want
        if name != "mix":
            assert kept.columns == docs.columns
        if name == "private":
            from dedupcap.llm.personal_data import Finder

            find = Finder()
            assert not any(find.spans(r.text) for r in kept.collect())
    assert kept.where("taken <= 0 or taken > 2 * size").count() == 0 < kept.count()


def test_pipeline_edge_cases(spark):
    """Nulls in any column, empty tables, repeated ids and rows, long texts and columns with clashing names, in every stage."""
    corpus = pytest.importorskip("corpus_pipeline")
    sf = "/root/testdata/sf0.001"
    r = random.Random(1)
    words = [f"word{k}" for k in range(400)]
    prose = lambda n: " ".join(r.choice(words) for _ in range(n))
    a, b = prose(300), prose(200)
    rows = [(1, a, "en", "s", 1), (2, a, None, None, None), (2, b, "en", "s", 1), (None, prose(100), "en", "s", 1), (None, None, None, None, None), (3, "", "en", "s", 0), (4, None, "en", "s", None), (5, prose(60_000), "en", "t", 1), (5, a, "en", "t", 1), (6, b, "en", "s", 1), (6, b, "en", "s", 1), (7, prose(80) + " me@x.org", "en", None, 1)]
    df = spark.createDataFrame([(*x, "v", 0.5, True, 7) for x in rows], "doc_id long, text string, lang string, source string, n_chars long, _listed string, _key double, _flag boolean, component_id int")
    for docs in (df, df.where("false")):
        for name, stage in corpus.STAGES:
            out = stage(spark, docs, sf)
            got = out.collect()
            if name != "mix":
                assert out.columns == df.columns
            if docs is not df:
                assert got == []
            elif name == "near_duplicates":
                assert sorted(((x.doc_id, x.text) for x in got), key=str) == sorted(((i, t) for i, t in {(i, t) for i, t, *_ in rows if i in (1, 3, 4, 7, None)}), key=str)
            elif name == "benchmark":
                assert len(got) == len(rows)
            elif name == "private":
                assert len(got) == len(rows) and [x.text[-7:] for x in got if x.doc_id == 7] == ["<EMAIL>"] and sum(x.text is None for x in got) == 2
            elif name == "quality":
                assert all(len((x.text or "").split()) >= 50 for x in got)
            else:
                assert all(0 < x.taken <= 2 * x.size for x in got)
