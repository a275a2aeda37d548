"""Brute-force, round-trip and SQL tests of the training-data operators on small tables with nulls, empties, repeats and odd columns."""

import base64
import collections
import hashlib
import os
import random
import re
import zlib

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from howprov.llm import ann, common, components, html_extraction, licenses, linededup, mixing, neardup, packing, quality, toxicity, warc

DOCS = "doc_id long, text string, lang string, source string, n_chars long, key string, n long, v string, h long, k string"


def write(spark, path, rows, schema, name="documents"):
    spark.createDataFrame(rows, schema).coalesce(2).write.parquet(f"{path}/{name}.parquet")
    return str(path)


def docs_rows():
    rnd = random.Random(3)
    vocab = ["alpha", "Beta", "gamma", "delta", "eps", "zeta", "eta", "theta", "Iota", "kappa", "é", "ß", "日本", "x" * 30]
    shared = "This very line is shared by many documents."
    texts = [None, "", " \n\t", "one", "one two", "One TWO", "a\n\nb\n"]
    for i in range(40):
        lines = [" ".join(rnd.choice(vocab) for _ in range(rnd.randint(1, 14))) for _ in range(rnd.randint(1, 6))]
        if i % 4 == 0:
            lines.insert(rnd.randrange(len(lines) + 1), "  " + shared.upper() + "\r")
        texts.append("\n".join(lines))
    texts += [texts[10], texts[10] + " tail", "long " * 3000 + texts[11], shared + "\n" + shared, "Licensed under the Apache License, Version 2.0.\nRest. Released under the MIT License. End"]
    rows = [(i, t, ["en", "de", None][i % 3], [f"src{i % 5}", None, "odd"][i % 3 if i % 7 == 0 else 0], len(t or ""), "k", i, "v", i, "k") for i, t in enumerate(texts)]
    return rows


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    return write(spark, tmp_path_factory.mktemp("docs"), docs_rows(), DOCS)


def empty_folder(spark, tmp_path, name, schema):
    spark.createDataFrame([], schema).write.parquet(f"{tmp_path}/{name}.parquet")
    return str(tmp_path)


def sql_rows(folder, sql, tables=("documents",)):
    con = duckdb.connect()
    for t in tables:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{folder}/{t}.parquet/*.parquet'")
    got = con.execute(sql)
    cols = [d[0] for d in got.description]
    return sorted(repr(sorted(zip(cols, r, strict=True))) for r in got.fetchall())


def rows_of(df):
    return sorted(repr(sorted(r.asDict().items())) for r in df.collect())


@pytest.mark.parametrize("run,sql", [(mixing.op1_mixing, mixing.OP1_SQL), (neardup.op2_near_duplicates, neardup.OP2_SQL), (licenses.op5_license_scan, licenses.OP5_SQL), (linededup.op10_line_dedup, linededup.OP10_SQL)])
def test_sql_agrees_on_odd_rows(spark, folder, run, sql):
    assert rows_of(run(spark, folder)) == sql_rows(folder, sql)


@pytest.mark.parametrize("run", [mixing.op1_mixing, neardup.op2_near_duplicates, quality.op4_quality_rules, licenses.op5_license_scan, packing.op9_packing, linededup.op10_line_dedup])
def test_empty_tables(spark, tmp_path, run):
    assert run(spark, empty_folder(spark, tmp_path, "documents", DOCS)).count() == 0


def test_empty_pages_vectors_and_labels(spark, tmp_path):
    path = empty_folder(spark, tmp_path, "pages", "page_id long, url string, html string")
    empty_folder(spark, tmp_path, "embeddings", "vec_id long, embedding array<float>, label int")
    empty_folder(spark, tmp_path, "documents", DOCS)
    empty_folder(spark, tmp_path, "labels", "doc_id long, quality int, toxic int")
    for run in (html_extraction.op6_html_extraction, warc.op7_warc, ann.op3_nearest_neighbours, toxicity.op8_toxicity):
        assert run(spark, path).count() == 0


# --- mixing -----------------------------------------------------------------------------------------------------------------------------------


def test_shortages_go_to_siblings_before_ancestors(spark):
    leaves = spark.createDataFrame([("d0", "en", "a", 10), ("d0", "en", "b", 1000), ("d1", "en", "c", 1000)], "domain string, lang string, source string, tokens long")
    plan = mixing.allocate(leaves, {"domain": {"d0": 1, "d1": 1}, "source": {"a": 1, "b": 1}}, F.lit(400), 1)
    assert {r["source"]: r["budget"] for r in plan.collect()} == {"a": 10, "b": 190, "c": 200}
    plan = mixing.allocate(leaves, {"domain": {"d0": 3, "d1": 0}}, F.lit(5000), 2)
    assert {r["source"]: r["budget"] for r in plan.collect()} == {"a": 20, "b": 2000}


def test_budgets_are_spent_to_the_token(spark, folder):
    rows = mixing.counted(spark.read.parquet(f"{folder}/documents.parquet"))
    total = rows.agg(F.sum("n_tokens")).first()[0]
    for percent, epochs in ((50, 1), (130, 3)):
        assert mixing.mix(rows, {}, percent, epochs).agg(F.sum("take_tokens")).first()[0] == total * percent // 100


def test_running_start_is_a_prefix_sum(spark):
    df = spark.createDataFrame([("a" if i % 3 else "b", i, i % 7) for i in range(2000)], "g string, i long, n long")
    got = common.running_start(df, ["g"], F.md5(F.col("i").cast("string")), ["i"], "n", "start", "rank").collect()
    for g in "ab":
        at = 0
        mine = sorted((r for r in got if r["g"] == g), key=lambda r: hashlib.md5(str(r["i"]).encode()).hexdigest())
        for rank, r in enumerate(mine):
            assert (r["start"], r["rank"]) == (at, rank)
            at += r["n"]


# --- near-duplicates --------------------------------------------------------------------------------------------------------------------------


def brute_components(texts, k, percent):
    def words(t):
        w = (t or "").encode().lower().split()
        return frozenset([tuple(w)] if 0 < len(w) < k else [tuple(w[i : i + k]) for i in range(len(w) - k + 1)] if w else [])

    sets = {d: words(t) for d, t in texts.items()}
    root = {d: d for d in sets}

    def find(d):
        while root[d] != d:
            d = root[d]
        return d

    ids = sorted(sets)
    for i, a in enumerate(ids):
        for b in ids[:i]:
            x, y = sets[a], sets[b]
            if x and y and 100 * len(x & y) >= percent * len(x | y):
                p, q = find(a), find(b)
                root[max(p, q)] = min(p, q)
    return {d: (len(sets[d]), find(d)) for d in ids}


@pytest.mark.parametrize("k,percent", [(3, 85), (5, 80)])
def test_near_duplicates_against_all_pairs(spark, k, percent):
    """Groups whose members lie on both sides of the threshold, chains, copies, short texts; the hub need not be like all."""
    rnd = random.Random(k)
    vocab = [f"w{i}" for i in range(400)]
    texts = {}
    for g in range(8):
        base = [rnd.choice(vocab) for _ in range(rnd.choice([6, 40, 120]))]
        for j in range(25):
            t = list(base)
            for _ in range(rnd.choice([0, 0, 1, 1, 2, 3, 5])):
                t[rnd.randrange(len(t))] = rnd.choice(vocab)
            base = t if rnd.random() < 0.2 else base
            texts[g * 100 + j * 3] = " ".join(t).upper() if j % 5 == 0 else "\n".join(t)
    df = spark.createDataFrame(list(texts.items()), "doc_id long, text string").repartition(3)
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in neardup.near_duplicates(df, k, percent).collect()}
    assert got == brute_components(texts, k, percent)


def test_components_of_paths_and_stars(spark):
    edges = [(i, i + 1) for i in range(100, 160)] + [(1, i) for i in range(2, 50)] + [(70, 71), (71, 70), (80, 80)]
    got = {r["vertex"]: r["component"] for r in components.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {i: 100 for i in range(101, 161)} | {i: 1 for i in range(2, 50)} | {71: 70}


def test_documents_without_or_with_repeated_id(spark):
    text = " ".join(f"w{i}" for i in range(30))
    df = spark.createDataFrame([(None, text), (5, text), (5, "other words here now then"), (9, text), (7, "other words here now then"), (8, None)], "doc_id long, text string")
    got = sorted((r["doc_id"] or -1, r["component_id"] if r["component_id"] is not None else -1, r["kept"]) for r in neardup.near_duplicates(df, 3, 85).collect())
    assert got == [(-1, -1, True), (5, 5, True), (5, 5, True), (7, 5, False), (8, 8, True), (9, 5, False)]


# --- nearest neighbours ------------------------------------------------------------------------------------------------------------------------


def test_repeated_id_links_its_texts(spark):
    x, y, z = (" ".join(f"{p}{i}" for i in range(60)) for p in "xyz")
    rows = [(1, x), (5, x), (5, y), (7, y), (8, y + " tail"), (9, z), (None, z)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = {(r["doc_id"], r["component_id"], r["kept"]) for r in neardup.near_duplicates(docs).collect()}
    assert got == {(1, 1, True), (5, 1, False), (7, 1, False), (8, 1, False), (9, 9, True), (None, None, True)}


def test_nearest_neighbours(spark, tmp_path):
    rng = np.random.default_rng(1)
    rows = [(i, [float(x) for x in rng.normal(i % 7, 1.0, 16)], 0) for i in range(900)]
    rows += [(1000 + i, [1.0] * 16, 0) for i in range(300)] + [(2000, None, 0), (2100, [0.0] * 16, 0), (2200, [float("nan")] * 16, 0), (2300, [1.0, None] * 8, 0), (2400, [float("inf")] * 16, 0), (None, [1.0] * 16, 0)]
    spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int").write.parquet(f"{tmp_path}/embeddings.parquet")
    got = collections.defaultdict(list)
    for r in sorted(ann.op3_nearest_neighbours(spark, str(tmp_path)).collect(), key=lambda r: r["rank"]):
        got[r["query_id"]].append((r["vec_id"], r["score"]))
    ids = np.array([r[0] for r in rows[:1200]])
    points = np.array([np.float32(r[1]) for r in rows[:1200]], float)
    assert set(got) == {i for i in ids if i % 100 == 0}
    hits = 0
    for q, found in got.items():
        d = np.sqrt(((points - points[ids == q][0]) ** 2).sum(axis=1))
        best = [int(ids[i]) for i in np.lexsort((ids, d)) if ids[i] != q][:10]
        hits += len({x for x, _ in found} & set(best))
        assert len(found) == 10 and all(abs(s - d[ids == x][0]) < 1e-9 for x, s in found)
    assert hits >= 0.95 * 10 * len(got)
    assert [x for x, _ in got[1000]] == list(range(1001, 1011))


# --- quality -----------------------------------------------------------------------------------------------------------------------------------


def test_quality_counts_against_brute_force(spark, folder):
    expected = {}
    for d, text, *_ in docs_rows():
        t = text or ""
        w = [x for x in re.split(r"[\x20\x09-\x0D]+", t) if x]
        seen, dup = set(), 0
        for line in t.split("\n"):
            if line.strip("\t\n\x0b\x0c\r "):
                dup += line in seen
                seen.add(line)
        windows = collections.Counter(tuple(w[i : i + 3]) for i in range(len(w) - 2))
        repeat = len({j for i in range(len(w) - 2) if windows[tuple(w[i : i + 3])] > 1 for j in (i, i + 1, i + 2)})
        failed = len(w) < 50 or 100 * repeat > 50 * len(w)
        expected[d] = (len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in t), dup, repeat, failed)
    got = {r["doc_id"]: tuple(r)[1:7] for r in quality.op4_quality_rules(spark, folder).collect()}
    assert got == expected


def test_outliers_are_rejected_and_the_rest_kept(spark):
    rnd = random.Random(5)
    word = lambda: "".join(rnd.choice("abcdefgh") for _ in range(rnd.randint(2, 9)))
    rows = [(i, " ".join(word() for _ in range(rnd.randint(80, 400))), "en", f"s{i % 2}") for i in range(240)]
    rows += [(1000 + i, " ".join(word() + "###$" for _ in range(200)), "en", "s0") for i in range(12)]
    rows += [(2000, " ".join(word() for _ in range(100)), "xx", "rare")]
    got = {r["doc_id"]: r for r in quality.judge(spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")).collect()}
    assert not any(got[1000 + i]["kept"] for i in range(12)) and got[2000]["kept"]
    assert sum(got[i]["kept"] for i in range(240)) >= 238


def concentrated(x, half, floors, starts):
    """Plain numpy: the regularised least determinant estimate that concentration steps from ``starts`` (mean, covariance) lead to."""
    best = None
    for m, c in starts:
        last = np.inf
        for _ in range(200):
            d = np.einsum("ij,jk,ik->i", x - m, np.linalg.inv(c), x - m)
            near = x[d <= np.sort(d)[int(np.ceil(half * len(x))) - 1]]
            m, c = near.mean(0), np.cov(near.T, bias=True) + np.diag(np.square(floors))
            log_det = np.linalg.slogdet(c)[1]
            if last - log_det < 1e-9:
                break
            last = log_det
        if best is None or log_det < best[0]:
            best = log_det, m, c
    return best


def test_least_determinant_against_many_random_starts(spark):
    rng = np.random.default_rng(4)
    groups = {}
    for g, n in (("plain", 90), ("far", 200), ("tight", 300)):
        mix = rng.normal(size=(5, 5))
        x = rng.normal(size=(n, 5)) @ mix
        if g != "plain":
            x[: n // 5] = rng.normal(size=(n // 5, 5)) * (0.05 if g == "tight" else 1.0) + 12 * rng.normal(size=5)
        groups[g] = x
    rows = [(g, *map(float, r)) for g, x in groups.items() for r in x] + [("few", 0.0, 0.0, 0.0, 0.0, 0.0)] * 49
    fit = {r["g"]: r for r in quality.estimates(spark.createDataFrame(rows, "g string, " + ", ".join(f"{x} double" for x in quality.X))).collect()}
    assert set(fit) == set(groups)
    for g, x in groups.items():
        picks = [x[rng.choice(len(x), 8, replace=False)] for _ in range(60)]
        log_det, mean, cov = concentrated(x, 0.75, quality.FLOORS, [(p.mean(0), np.cov(p.T, bias=True) + np.diag(np.square(quality.FLOORS))) for p in picks])
        q = np.zeros((5, 5))
        for i, j in quality.PAIRS:
            q[i, j] = q[j, i] = fit[g][f"q{i}{j}"]
        m = np.array([fit[g][f"m{i}"] for i in range(5)])
        assert abs(fit[g]["log_det"] + np.linalg.slogdet(q)[1]) < 1e-8 and fit[g]["fell"] <= quality.TOLERANCE
        assert fit[g]["log_det"] <= log_det + 0.05
        mine = np.einsum("ij,jk,ik->i", x - m, q, x - m)
        brute = np.einsum("ij,jk,ik->i", x - mean, np.linalg.inv(cov), x - mean)
        scale = lambda d: 4.3515 / max(np.sort(d)[(len(d) + 1) // 2 - 1], 4.3515)
        assert abs(fit[g]["scale"] - scale(mine)) < 1e-8
        clear = np.abs(brute * scale(brute) - quality.CUTOFF) > 3
        assert ((mine * scale(mine) > quality.CUTOFF) == (brute * scale(brute) > quality.CUTOFF))[clear].all()
        if g != "plain":
            assert (mine[: len(x) // 5] * scale(mine) > quality.CUTOFF).all()


def test_constant_statistics_and_ties(spark):
    rows = [("same", 5.0, 1.5, 0.0, 0.0, 0.0)] * 60 + [("same", 5.0, 1.5, 6.0, 0.0, 0.0)] * 3
    (fit,) = quality.estimates(spark.createDataFrame(rows, "g string, " + ", ".join(f"{x} double" for x in quality.X))).collect()
    assert [fit[f"m{i}"] for i in range(5)] == [5.0, 1.5, 0.0, 0.0, 0.0] and fit["scale"] == 1.0
    assert abs(fit["log_det"] - 2 * np.log(quality.FLOORS).sum()) < 1e-9


# --- licences ----------------------------------------------------------------------------------------------------------------------------------


def test_rules_need_their_order(spark):
    s = licenses.SENTENCES
    texts = [f"{s[202]}\n{s[203]}", f"{s[203]}\n{s[202]}", f"x. {s[501]}\n{s[502]}\ny.\n{s[503]}\n{s[504]}", s[301].upper(), None]
    got = {r["doc_id"]: (r["licenses"], r["license_class"]) for r in licenses.scan(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()}
    assert got == {0: ("MIT", "permissive"), 1: ("", "none"), 2: ("BSD-3-Clause", "permissive"), 3: ("GPL-3.0", "copyleft"), 4: ("", "none")}


def test_wrapped_notices(spark):
    import textwrap

    s = licenses.SENTENCES
    wrapped = lambda width, prefix, *parts: "\n".join(textwrap.fill(p, width, initial_indent=prefix, subsequent_indent=prefix, break_long_words=False, break_on_hyphens=False) if p else prefix.rstrip() for p in parts)
    apache = wrapped(72, "# ", f"{s[102]};", s[103], s[104].rsplit(" ", 1)[0], "", s[104].rsplit(" ", 1)[1], "", f"Unless agreed to in writing, software {s[105]}")
    mit = wrapped(78, "", "MIT License", "", s[202], "", s[203])
    gpl = wrapped(70, " * ", f"{s[302]}", "", f"It is without any warranty.  {s[303]}").replace("\n", "\r\n")
    bsd = wrapped(75, "// ", s[501], "", f"1. {s[502]}", "", f"2. {s[503]}", "", f"3. {s[504]}")
    texts = [apache, mit, gpl, bsd, "Licensed under the Apache\nLicense, Version 2.0", "Licensed under CC BY 4.0 in part", "Licensed under. CC BY 4.0", f"of all.\n\n{s[401]}\n\n{s[401]}"]
    got = {r["doc_id"]: (r["licenses"], r["license_class"], r["sentence_ids"]) for r in licenses.scan(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()}
    assert [got[i][0] for i in range(5)] == ["Apache-2.0", "MIT", "GPL-3.0", "BSD-3-Clause", "Apache-2.0"] and got[2][1] == "copyleft"
    assert got[0][2] == "|102|103|104|" and got[3][2] == "|501|502|503|504|" and got[5] == got[6] == ("", "none", "") and got[7][2] == "|401|401|"


# --- html --------------------------------------------------------------------------------------------------------------------------------------


def test_main_text():
    page = """<!DOCTYPE html><html><head><title>T</title><style>p{}</style><script>var a = "</p><article>no";</script></head><body><header>Top</header><nav><ul><li>m</li></ul></nav>
<div class="cookie-notice">We use</div><main><article><h1>Head&nbsp;line</h1><p>One <b>bo</b>ld &amp; more<br>line<p>Two &#8364;</p><aside>side</aside><div class="ad">Buy</div><form><input value="x">f</form>
<section class="comments"><p>first!</p></section></article></main><div id="sidebar">s</div><footer>f</footer></body></html>"""
    assert html_extraction.parse(page)[0] == "Head line One bold & more line Two €"
    assert html_extraction.parse("<body><div>plain <i>x</i>y</div><p>z") [0] == "plain xy z"
    assert html_extraction.parse("<script>never closed <p>x")[0] == "" and html_extraction.parse(None)[0] == "" and html_extraction.parse("a < b && c")[0] == "a < b && c"


def test_templates_of_a_site_are_deleted(spark):
    box = "<div><span>Follow us everywhere</span></div>"
    rows = [(i, f"http://h.example/{i}", f"<html><body>{box}<div><p>Text number {i} is here</p></div>{box if i % 2 else ''}</body></html>") for i in range(8)]
    rows += [(100, "http://other.example/1", f"<body>{box}<div>own</div></body>"), (101, None, None), (102, "http://h.example/x", "<body><article><p>shared par</p><p>tail</p></article></body>")]
    rows += [(200 + i, f"http://h.example/y{i}", f"<body><article><p>shared par</p><p>own {i}</p></article></body>") for i in range(8)]
    got = {r["page_id"]: r["text"] for r in html_extraction.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert got[3] == "Text number 3 is here" and got[100] == "Follow us everywhere own" and got[101] == "" and got[202] == "shared par own 2"


def test_content_of_landmarks_and_copies_of_a_page_stay(spark):
    page = "<body><div class='wrap'><article><ul><li>same list</li></ul><div>same passage</div><p>own {}</p></article></div><p>after {}</p></body>"
    rows = [(i, f"http://a.example/{i}", page.format(i, i)) for i in range(8)]
    rows += [(100 + i, f"http://b.example/{i}", "<body><div><article>one article</article></div></body>") for i in range(8)]
    rows += [(200 + i, f"http://c.example/{i}", "<body><div><p>copied text</p></div></body>") for i in range(8)]
    rows += [(300 + i, f"http://d.example/{i}", f"<body>{'<div>rare passage</div>' if i < 6 else ''}<div>own {i}</div></body>") for i in range(60)]
    rows += [(400 + i, None if i % 2 else "odd", f"<body><div>no host</div><div>own {i}</div></body>") for i in range(12)]
    got = {r["page_id"]: r["text"] for r in html_extraction.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert got[3] == "same list same passage own 3" and got[103] == "one article" and got[203] == "copied text"
    assert got[303] == "rare passage own 3" and got[404] == "no host own 4" and got[405] == "no host own 5"


def test_landmarks_in_wrappers_with_boilerplate_names():
    text = lambda page: html_extraction.parse(page)[0]
    for name in ("class='sidebar-right'", "class='search-results'", "class='ad-free'", "class='form-page'", "id='top'", "class='comments-open'"):
        assert text(f"<body><div {name}><nav>n</nav><article><p>own</p><div class='ad'>buy</div></article></div></body>") == "own"
    assert text("<body><div class='sidebar'>s<div><main>own</main></div>t</div><p>imprint</p></body>") == "own"
    assert text("<body><article>own</article><div class='related'><article>other</article></div></body>") == "own"
    assert text("<body><div>own</div><div id='comments'><article>first!</article></div></body>") == "own"
    assert text("<body><article>own<div class='sidebar'><article>x</article></div></article></body>") == "own"
    assert text("<body><div class='sidebar'>s</div><nav><article>x</article></nav><div hidden><article>y</article></div>own</body>") == "own"


# --- warc --------------------------------------------------------------------------------------------------------------------------------------


@pytest.mark.parametrize("split", [64, 1000, 1 << 20])
def test_archives_round_trip(spark, tmp_path, split):
    rnd = random.Random(1)
    rows = [(i, f"http://a/{i}\r\nX: y", rnd.choice(["same", "sämé", None, "", "x" * 5000, f"page {i} " * rnd.randint(1, 400), "\x1f\x8b\x08 WARC/1.1\r\n"])) for i in range(120)]
    rows += [(7, "http://again", "same"), (None, None, "same")]
    manifest = warc.write_archives(spark.createDataFrame(rows, "page_id long, url string, html string").repartition(3), str(tmp_path / "out"), min_bytes=3)
    assert manifest.agg(F.sum("records")).first()[0] == len(rows)
    got = warc.read_archives(manifest, split).collect()
    assert len({(r["path"], r["offset"]) for r in got}) == len(rows) == len(got)
    largest = {}
    for p, _, h in rows:
        largest[h or ""] = max(largest.get(h or "", -1), -1 if p is None else p)
    expected = []
    for p, _, h in rows:
        h = h or ""
        revisit = len(h.encode()) >= 3 and p is not None and p < largest[h]
        expected.append((p, len(h.encode()), base64.b32encode(hashlib.sha1(h.encode()).digest()).decode(), "revisit" if revisit else "response", largest[h] if revisit else None, b"" if revisit else h.encode()))
    number = lambda x: None if x is None else int(x)
    mine = [(number(r["fields"].get("x-page-id")), r["payload_bytes"], r["payload_digest"], r["fields"]["warc-type"], number(r["fields"].get("x-refers-to-page")), bytes(r["payload"])) for r in got]
    assert sorted(map(repr, mine)) == sorted(map(repr, expected))


# --- toxicity ----------------------------------------------------------------------------------------------------------------------------------


def distance(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        new = [i]
        for j, y in enumerate(b, 1):
            new.append(min(row[j] + 1, new[-1] + 1, row[j - 1] + (x != y)))
        row = new
    return row[-1]


def test_automata_find_all_terms_within_the_distance():
    rnd = random.Random(2)
    word = lambda: "".join(rnd.choice("abc") for _ in range(rnd.randint(1, 8)))
    terms = sorted({word() for _ in range(40)})
    for _ in range(200):
        w = word()
        for k in (0, 1, 2):
            assert sorted(toxicity.matches(toxicity.trie(terms), w, k)) == sorted((i, d) for i, t in enumerate(terms) if (d := distance(t, w)) <= k)
    look = toxicity.Model(["worthless", "extraordinarily"]).lookup()
    assert look["worthles"] == (0, 1) and look["wrthless"] == (0, 1) and look["worthy"] is None and look["extraordnarly"] == (1, 2)


def toxic_table(spark, tmp_path):
    rnd = random.Random(4)
    vocab = ["".join(rnd.choice("aeioulnrst") for _ in range(rnd.randint(3, 8))) for _ in range(600)]
    docs, labels = [], []
    for i in range(900):
        words = [rnd.choice(vocab) for _ in range(rnd.randint(20, 120))]
        toxic = int(i % 5 == 0)
        for _ in range(3 * toxic):
            words.insert(rnd.randrange(len(words)), rnd.choice(["grumblefoot", "wretchling", "snivelbag"]))
        docs.append((i, " ".join(words), "en", "s", 0))
        if i % 2:
            labels.append((i, 1, toxic))
    docs += [(5000, "you grumblefot and wretchlin and snivelbagg", "en", "s", 0), (5001, None, "en", "s", 0), (5002, "", "en", "s", 0)]
    spark.createDataFrame(docs, "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    return str(tmp_path), dict((d, int(d % 5 == 0)) for d, *_ in docs[:900])


def test_held_out_accuracy_and_misspelled_terms(spark, tmp_path):
    path, truth = toxic_table(spark, tmp_path)
    got = {r["doc_id"]: r for r in toxicity.op8_toxicity(spark, path).collect()}
    held = [d for d in truth if zlib.crc32(str(d).encode()) % 3 == 1]
    assert all(got[d]["held_out"] for d in held) and sum(r["held_out"] for r in got.values()) >= len(held)
    assert sum(got[d]["predicted"] == truth[d] for d in held) >= 0.98 * len(held)
    assert got[5000]["score"] > got[5001]["score"] == got[5002]["score"] and got[5001]["predicted"] == 0


def test_all_terms_with_evidence_are_kept(spark):
    rnd = random.Random(6)
    word = lambda letters: "".join(rnd.choice(letters) for _ in range(9))
    terms, plain = sorted({word("bcdfgkmpvz") for _ in range(500)}), [word("aeilnorstu") for _ in range(600)]
    rows = [(i, " ".join(rnd.sample(terms, 60 if i % 3 == 0 else 0) + rnd.sample(plain, 30)), int(i % 3 == 0)) for i in range(1800)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, toxic int")
    assert sorted(toxicity.fit(docs.drop("toxic"), docs.select("doc_id", "toxic")).terms) == terms


def test_mentions_count_less():
    m = toxicity.Model(["wretchling"], [5.0])
    look = m.lookup()
    score = lambda t: m.score(m.features(t, look))
    assert score("you wretchling there") > score('they wrote "wretchling" there') and score("you wretchling there") > score("> wretchling")


# --- packing -----------------------------------------------------------------------------------------------------------------------------------


def test_packing_tiles_every_document(spark, folder):
    from howprov import _tokenizer_assets
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    docs = {r[0]: r[1] for r in docs_rows()}
    ids = {d: tok.encode(t or "", add_special_tokens=False).ids + [2] for d, t in docs.items()}
    by_doc, by_seq = collections.defaultdict(list), collections.defaultdict(list)
    for r in packing.op9_packing(spark, folder).collect():
        piece = np.array(ids[r["doc_id"]][r["start"] : r["start"] + r["length"]], "<u4").tobytes()
        assert zlib.crc32(piece) == r["ids_crc32"] and r["doc_tokens"] == len(ids[r["doc_id"]]) and r["length"] > 0
        by_doc[r["doc_id"]].append((r["start"], r["length"]))
        by_seq[r["sequence_id"]].append((r["offset"], r["length"]))
    for parts, total in [(by_doc[d], len(ids[d])) for d in docs] + [(x, None) for x in by_seq.values()]:
        at = 0
        for start, length in sorted(parts):
            assert start == at
            at += length
        assert at == total if total is not None else at <= packing.CAPACITY
    assert sorted(by_seq) == list(range(len(by_seq)))


def test_cutting_stock_covers_demand_near_its_bound():
    rng = np.random.default_rng(2)
    for units, n in ((64, 3000), (128, 700), (16, 5)):
        demand = np.zeros(units + 1, int)
        for u in rng.integers(1, units, n):
            demand[u] += 1
        plan, value = packing.cutting_stock(demand, units)
        used = sum(p * c for p, c in plan)
        assert (used == demand).all() and all((p * np.arange(units + 1)).sum() <= units for p, _ in plan)
        assert sum(c for _, c in plan) <= max(value * 1.01 + 3, 5)
    assert packing.cutting_stock(np.zeros(65, int), 64)[0] == []


# --- pipeline ----------------------------------------------------------------------------------------------------------------------------------


@pytest.mark.skipif(not os.path.exists(os.path.join(os.path.dirname(__file__), "../../corpus_pipeline.py")), reason="the pipeline has been taken away")
def test_pipeline_stages(spark, tmp_path):
    import corpus_pipeline

    path, truth = toxic_table(spark, tmp_path)
    docs = spark.read.parquet(f"{path}/documents.parquet")
    names = [n for n, _ in corpus_pipeline.STAGES]
    assert names == ["toxicity", "line dedup", "near-duplicates", "mixing", "packing"]
    seen = {}
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, path)
        if name != "packing":
            assert out.columns == docs.columns
            assert {r["doc_id"] for r in out.select("doc_id").collect()} <= {r["doc_id"] for r in docs.select("doc_id").collect()}
        docs = common.cut(out, "test-stage")
        seen[name] = docs.count()
    assert seen["toxicity"] < 903 and seen["line dedup"] == seen["toxicity"] and seen["mixing"] < seen["near-duplicates"]
    assert corpus_pipeline.run(spark, path).select("doc_id").distinct().count() == docs.select("doc_id").distinct().count()


# --- rows and names that clash, damage, and versions in plain Python ---------------------------------------------------------------------------------


def test_lines_are_counted_by_document(spark):
    line = "a line that is long enough"
    rows = [(1, line, "a"), (1, line + "\nx", "b"), (2, line, "c")]
    out, n, dropped = linededup.drop_shared_lines(spark.createDataFrame(rows, "doc_id long, text string, n_lines string"))
    assert out.columns == ["doc_id", "text", "n_lines", n, dropped] and n != "n_lines" and out.agg(F.sum(dropped)).first()[0] == 0
    rows = [(1, line, "g"), (1, "y\n" + line, "g"), (2, line, "g"), (3, line.upper() + " ", "g"), (None, "z\n" + line, "g")]
    out, n, dropped = linededup.drop_shared_lines(spark.createDataFrame(rows, "doc_id long, text string, gone string"))
    assert sorted((r["doc_id"] or 0, r["text"], r[n], r[dropped], r["gone"]) for r in out.collect()) == [(0, "z", 2, 1, "g"), (1, "", 1, 1, "g"), (1, "y", 2, 1, "g"), (2, "", 1, 1, "g"), (3, line.upper() + " ", 1, 0, "g")]


def test_temporary_tables_go(spark):
    path = lambda df: df._written_at.removeprefix("file:")
    with common.temporary(spark) as outer:
        with common.temporary(spark) as keep:
            a, b = common.cut(spark.range(3), "a"), keep(common.cut(spark.range(4), "b"))
        assert not os.path.exists(path(a)) and b.count() == 4
        outer(b)
    assert b.count() == 4 and common.fresh_names(b, "id", "x") == ["_id", "x"]


def test_damaged_members_are_reported():
    import io

    members = [warc.record(i, "u", f"page {i} ".encode() * 5000 * (1 + 99 * (i == 3)), None) for i in range(8)]
    starts = [sum(map(len, members[:i])) for i in range(9)]
    data = bytearray(b"".join(members))
    for i in range(20):
        data[starts[5] + 200 + i] ^= 0x5A
    data = bytes(data[:-30])
    for step in (1000, 1 << 22):
        got = [r for at in range(0, len(data), step) for r in warc.records_in(io.BytesIO(data), at, at + step)]
        assert [(o, p) for o, _, p in got] == [(s, "damaged" if i == 5 else "cut off" if i == 7 else None) for i, s in enumerate(starts[:8])]
        assert all(warc.parse_record(d)[2] == f"page {i} ".encode() * 5000 * (1 + 99 * (i == 3)) for i, (_, d, p) in enumerate(got) if not p)


def test_plain_words_meet_the_whole_tokenizer():
    from howprov import _tokenizer_assets
    from tokenizers import Tokenizer

    path, rnd = _tokenizer_assets.path("word_bpe_49k.json"), random.Random(1)
    tok, many = Tokenizer.from_file(path), packing.document_ids(path)
    signs = [chr(i) for i in range(33, 127)] + list("ÀÉßÿ×÷µªºñçÞþŸİıΣσςAаБ日本éǅ٣½​\xa0\xad\x7f\x85") + ["'s", "'ll", " ", "\n", "\t", "9"]
    texts = ["".join(rnd.choice(signs) for _ in range(rnd.randint(0, 60))) for _ in range(1500)] + ["", "don't STOP, naïve café 2024!"]
    for text, got in zip(texts, many([t.encode() for t in texts]), strict=True):
        assert got == np.array([*tok.encode(text, add_special_tokens=False).ids, 2], "<u2").tobytes(), text


def test_packing_of_long_repeated_and_nameless_documents(spark):
    rnd = random.Random(8)
    text = lambda n: " ".join(rnd.choice(["ship", "harbour", "x,", "north"]) for _ in range(n))
    rows = [(1, text(13_000)), (1, text(700)), (None, text(50)), (None, None), (2, text(4096))] + [(10 + i, text(rnd.randint(20, 1500))) for i in range(60)]
    got = packing.pack(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert sum(r["length"] for r in got) == sum(r["doc_tokens"] for r in got if r["start"] == 0)
    by_seq = collections.defaultdict(list)
    for r in got:
        by_seq[r["sequence_id"]].append((r["offset"], r["length"]))
    for parts in by_seq.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= packing.CAPACITY
    total = sum(r["length"] for r in got)
    assert len(by_seq) <= -(-total // packing.CAPACITY) + 2 and sum(r["length"] == packing.CAPACITY for r in got) >= 3


def test_nearest_terms_against_all_distances():
    rnd = random.Random(3)
    for rep in range(60):
        letters = "ab" if rep % 2 else "abcd"
        word = lambda: "".join(rnd.choice(letters) for _ in range(rnd.randint(1, 14)))
        terms = sorted({word() for _ in range(12)})
        look = toxicity.Model(terms).lookup()
        for w in {word() for _ in range(20)} | {t[:i] + rnd.choice(letters) + t[i + rnd.randint(0, 1) :] for t in terms for i in (0, len(t) // 2, len(t))}:
            near = [(d, i) for i, t in enumerate(terms) if (d := distance(t, w)) <= toxicity.allowed_edits(t)]
            assert look[w] == ((terms.index(w), 0) if w in terms else min(near)[::-1] if near else None)


def test_scores_against_plain_python():
    m = toxicity.Model(["wretchling", "snivelbag"], [5.0, 3.0], bias=-3.0)
    look = m.lookup()

    def plain(text):
        words, sums, at = re.findall(r"[^\W_]+", text), [0.0, 0.0, 0.0], 0
        for i, w in enumerate(words):
            low = text.index(w, at)
            at = low + len(w)
            hit = min(((distance(t, w.lower()), j) for j, t in enumerate(m.terms) if distance(t, w.lower()) <= toxicity.allowed_edits(t)), default=None)
            if hit:
                line = text[text.rfind("\n", 0, low) + 1 :].split("\n")[0]
                before, after = line[: low - text.rfind("\n", 0, low) - 1], line[low - text.rfind("\n", 0, low) - 1 + len(w) :]
                told = before.lstrip().startswith(">") or before.count('"') % 2 and '"' in after or any(x.lower() in toxicity.REPORT for x in words[max(0, i - 5) : i] + words[i + 1 : i + 6])
                sums[2 if told else 1 if hit[0] else 0] += m.weights[hit[1]]
        z = m.bias + sum(a * np.log1p(x) for a, x in zip(m.slopes, sums, strict=True))
        return 1 / (1 + np.exp(-z))

    for text in ("you wretchling", "İx \"wretchling\" y", "İİİ you Wretchlin and SNIVELBAGG\n> snivelbag", "they Said wretchling", "nothing", "", "a wretchling " * 3):
        assert m.score(m.features(text, look)) == pytest.approx(plain(text))
    assert m.score(m.features('İx "wretchling" y', look)) < m.score(m.features("İx wretchling y", look))


def test_every_candidate_can_be_confirmed(spark):
    texts = [(i, " ".join(f"w{j + 40 * (i // 3)}" for j in range(40 - i % 3))) for i in range(9)]
    rows = neardup.near_duplicates(spark.createDataFrame(texts, "doc_id long, text string"), 3, 85, slack=None).collect()
    assert {r["doc_id"]: r["component_id"] for r in rows} == {i: i - i % 3 for i in range(9)}
