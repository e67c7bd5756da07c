import hashlib
import io
import math
import random
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest

from heavybox.llm import toxicity as X
from heavybox.llm import warc as W
from heavybox.llm.components import connected_components
from heavybox.llm.decontaminate import contaminated
from heavybox.llm.line_dedup import BloomPair, dedup_lines, suspects
from heavybox.llm.neardup import near_duplicates
from heavybox.llm.queries import URL_RULES
from heavybox.llm.topk import exact_top_k
from heavybox.llm.url_templates import filter_urls
from pyspark.sql import functions as F

from .helpers import corpus, docs_frame, sentence, words


# 1: URL filter


IDS = r"([0-9][0-9._-]*|[0-9a-fA-F]{8}(-[0-9a-fA-F]{4}){3}-[0-9a-fA-F]{12}|(?=[a-fA-F]*[0-9])[0-9a-fA-F]{8,})(\.[A-Za-z]+)?"


def brute_tree(rows, rules, labels=None, min_support=3, many=10, z=1.96, reject_at=0.8, min_labels=4, strength=2.0):
    """rows: (id, url) -> id: (host, path, rule, verdict, template, branch, purity)."""
    pages = []
    for i, url in rows:
        host = path = ""
        if url and "://" in url:
            rest = url.split("://", 1)[1]
            cut = min([rest.index(c) for c in "/?#" if c in rest], default=len(rest))
            host = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in rest[:cut])
            path = rest[cut:]
            path = path[: min([path.index(c) for c in "?#" if c in path], default=len(path))]
        rule = act = None
        for a, r in sorted(rules, key=lambda r: len(r[1])):
            h, _, p = r.partition("/")
            if (host == h or host.endswith("." + h)) and path.startswith("/" + p):
                rule, act = r, a
        bad = {"block": 1, "allow": 0, None: (labels or {}).get(i)}[act]
        pages.append((i, host, path, rule, act, (path[1:] if path.startswith("/") else path).split("/"), bad))

    def sums(ps):
        known = [p[6] for p in ps if p[6] is not None]
        return sum(known), len(known)

    def apart(b, n, c, m):
        if not n or not m:
            return False
        q = (b + c) / (n + m)
        return abs(b / n - c / m) > z * math.sqrt(q * (1 - q) * (1 / n + 1 / m)) + 1e-12

    out = {}

    def below(ps, at, template, branch, purity, enough):
        rests = [p[5][at:] for p in ps]
        shared = 0
        while shared < min(map(len, rests)) - 1 and len({r[shared] for r in rests}) == 1:
            template += "/*" if re.fullmatch(IDS, rests[0][shared]) else "/" + rests[0][shared]
            shared += 1
        at += shared
        if len(ps) < min_support:
            for p in ps:
                end(p, template + "/*" * (len(p[5]) - at), branch, purity, enough)
            return
        values = defaultdict(list)
        for p in ps:
            values[p[5][at]].append(p)
        children, (all_b, all_n) = defaultdict(list), sums(ps)
        for v, mine in values.items():
            b, n = sums(mine)
            wide = len(mine) < many and len(values) >= 20 and len(ps) < many * len(values)
            named = len(mine) >= min_support and (not (wide or re.fullmatch(IDS, v)) or apart(b, n, all_b - b, all_n - n))
            children[template + "/" + (v if named else "*")] += mine
        classes = []
        for purity_, name in sorted((sums(c)[0] / sums(c)[1], k) for k, c in children.items() if sums(c)[1]):
            if classes and classes[-1][3] == purity_:
                classes[-1][2].append(name)
                continue
            tied = [k for k, c in children.items() if sums(c)[1] and sums(c)[0] / sums(c)[1] == purity_]
            b, n = (sum(sums(children[k])[x] for k in tied) for x in (0, 1))
            if classes and not apart(b, n, classes[-1][0], classes[-1][1]):
                classes[-1] = [classes[-1][0] + b, classes[-1][1] + n, [*classes[-1][2], name], purity_]
            else:
                classes.append([b, n, [name], purity_])
        judged = {}
        for b, n, names, _ in classes:
            names.sort()
            label = names[0] if len(names) == 1 else "{" + names[0] + "|" + (names[1] if len(names) == 2 else f"+{len(names) - 1}") + "}"
            for k in names:
                judged[k] = label, (b + strength * purity) / (n + strength)
        for k, mine in children.items():
            label, p_ = judged.get(k, (k, purity))
            for p in mine:
                if len(p[5]) == at + 1:
                    end(p, k, label, p_, enough)
            if more := [p for p in mine if len(p[5]) > at + 1]:
                below(more, at + 1, k, label, p_, enough)

    def end(p, template, branch, purity, enough):
        verdict = p[4] or ("block" if enough and purity >= reject_at else "allow")
        out.setdefault(p[0], []).append((p[1], p[2], p[3], verdict, template, branch, round(purity, 9)))

    all_b, all_n = sums(pages)
    for host in {p[1] for p in pages}:
        mine = [p for p in pages if p[1] == host]
        b, n = sums(mine)
        below(mine, 0, "", "", (b + strength * all_b / max(1, all_n)) / (n + strength), n >= min_labels)
    return out


def found_tree(out):
    got = defaultdict(list)
    for r in out.collect():
        got[r.page_id].append((r.host, r.path, r.rule, r.verdict, r.template, r.branch, round(r.purity, 9)))
    return got


def test_url_filter_equals_brute_force(spark):
    rng = random.Random(2)
    rows = []
    for i in range(600):
        host = rng.choice(["a.example.com", "b.example.net", "EXAMPLE.org", "c.example.com"])
        path = rng.choice(["/en/%d", "/de/%d.html", "/fr/x/%d", "/en/special/y/z/q/r/s%d", "/es/%d", "/%d"]) % rng.randrange(900)
        rows.append((i, f"https://{host}{path}{rng.choice(['', '?q=1', '#top', '/'])}"))
    rows += [(1000, None), (1001, "no scheme"), (1002, "://"), (1003, "http://x.com"), (1004, "http://y.com?u=http://z/"), (1005, "http://com/en/1"), (1006, "http://notcom/en/1"), (1007, "http://é.net/de/8")]
    rows += [(2000 + i, f"http://deep.example.net/{rng.choice(['x', 'y'])}/{rng.choice('pqr')}/{rng.choice(['de', 'en'])}/{rng.choice(['k', 'k/m', 'k/m/n'])}") for i in range(80)]
    rows += [(3000 + i, "http://long.example.com/en/" + "/".join(["z", "77"] * 900) + f"/{i % 2}") for i in range(5)] + [(4000, "http://one.example.com/" + "/".join("ab" * 5000))]
    frame = spark.createDataFrame([(*r, "x", "y") for r in rows], "page_id long, url string, host string, template string")
    labels = {i: int(u.count("/p/") > 0) for i, u in rows if 2000 <= i < 2060}
    given = spark.createDataFrame(list(labels.items()), "page_id long, bad int")
    assert found_tree(filter_urls(frame, URL_RULES, labels=given)) == brute_tree(rows, URL_RULES, labels)
    # the same rules as a table
    more = [*URL_RULES, *(("block", f"h{i}.org/") for i in range(600))]
    assert found_tree(filter_urls(frame, more)) == brute_tree(rows, more)
    assert filter_urls(frame.limit(0), URL_RULES).count() == 0
    twice = filter_urls(spark.createDataFrame([(None, "http://a.net/de/1"), (None, "http://a.net/de/1")], "page_id long, url string"), URL_RULES)
    assert [r.verdict for r in twice.collect()] == ["block", "block"]


def test_labels_reject_a_template(spark):
    rows = [(i, f"http://h.com/spam/{i}") for i in range(40)] + [(100 + i, f"http://h.com/good/{i}") for i in range(40)]
    labels = spark.createDataFrame([(i, 1) for i in range(10)] + [(100 + i, 0) for i in range(10)], "page_id long, bad int")
    got = {r.page_id: r.verdict for r in filter_urls(spark.createDataFrame(rows, "page_id long, url string"), [], labels=labels).collect()}
    assert all(got[i] == "block" for i in range(40)) and all(got[100 + i] == "allow" for i in range(40))


def judged(spark, rows):
    """rows: (path, bad or None) of one host -> the verdicts in order."""
    pages = spark.createDataFrame([(i, f"http://h.com{p}") for i, (p, _) in enumerate(rows)], "page_id long, url string")
    labels = spark.createDataFrame([(i, b) for i, (_, b) in enumerate(rows) if b is not None], "page_id long, bad int")
    got = {r.page_id: r.verdict for r in filter_urls(pages, [], labels=labels).collect()}
    return [got[i] for i in range(len(rows))]


def test_sections_of_large_hosts_are_kept_and_varying_places_pool(spark):
    rows = [(f"/sec{chr(65 + s // 8)}{chr(65 + s % 8)}/page{i}.html", int(s == 7) if i < 10 else None) for s in range(60) for i in range(50)]
    assert judged(spark, rows) == ["block" if p.startswith("/secAH/") else "allow" for p, _ in rows]
    # numbers vary by their shape, user names by their number; good ones among them have branches of their own
    names = [f"u{chr(97 + i // 26)}{chr(97 + i % 26)}" for i in range(100)]
    rows = [(f"/item/{1000 + i}/part-{k}", int(i != 3) if i % 2 or not k else None) for i in range(60) for k in "abcd"]
    rows += [(f"/user/{n}/{k}", int(n != "uad") if n < "uco" else None) for n in names for k in ("posts", "about", "likes", "photos")]
    assert judged(spark, rows) == ["allow" if p.startswith(("/item/1003/", "/user/uad/")) else "block" for p, _ in rows]


def test_trees_go_to_the_last_segment_and_siblings_merge_at_every_level(spark):
    rows = [(f"/shop/{c}/{w}{i}", int(c in "ab") if i < 3 else None) for c in "abcd" for w in ("one", "two") for i in range(8) if i % 2 == (w == "one")]
    rows = [(p, b if p[-1] in "012" else None) for p, b in rows]
    # each of these has too few labels alone; x/p joins x/q below x, then y/p above
    rows += [(f"/deep/{x}/{y}/{i}", 1 if i < 2 else None) for x, y in (("x", "p"), ("x", "q"), ("y", "p")) for i in range(5)]
    rows += [(f"/a/b/c/d/{w}/{i}", int(w == "bad") if i < 6 else None) for w in ("bad", "good") for i in range(12)]
    far = "/".join("pqrst" * 3)
    rows += [(f"/{far}/{w}/{i}/end", int(w == "bad") if i < 6 else None) for w in ("bad", "good") for i in range(9)]
    rows += [("/lone/" + "/".join("z" * 400), None)]
    bad = ("/shop/a/", "/shop/b/", "/deep/", "/a/b/c/d/bad/", f"/{far}/bad/")
    assert judged(spark, rows) == ["block" if p.startswith(bad) else "allow" for p, _ in rows]


# 2: decontamination


def window_similarity(doc, item, k=5):
    return best_window(doc, item, k)[0]


def best_window(doc, item, k=5):
    """(similarity, first word) of the best window, of equal ones the first."""
    a, b = words(doc), words(item)
    shingles = lambda w: [tuple(w[i : i + k]) for i in range(len(w) - k + 1)]
    target = Counter(shingles(b))
    best = (0.0, None)
    m = len(b)
    for s in range(max(1, len(a) - m + 1)):
        w = Counter(shingles(a[s : s + m]))
        common = sum((w & target).values())
        union = sum(w.values()) + sum(target.values()) - common
        if union and common / union > best[0]:
            best = (common / union, s)
    return best


def test_contaminated_equals_brute_force(spark):
    rng = random.Random(5)
    items = [(i, sentence(rng, rng.randrange(12, 50))) for i in range(25)] + [(90, "too short here"), (91, None), (92, ""), (93, "again " * 30), (None, "x y z a b c d")]
    docs = []
    for i in range(120):
        item = items[rng.randrange(25)][1].split()
        for _ in range(rng.choice([0, 0, 1, 2, 4])):
            at = rng.randrange(len(item))
            what = rng.random()
            item[at : at + 1] = [] if what < 0.3 else ["new", item[at]] if what < 0.6 else ["changed"]
        docs.append((i, f"{sentence(rng, rng.randrange(0, 60))}\n{' '.join(item).upper()}\t{sentence(rng, rng.randrange(0, 60))}"))
    docs += [(500, None), (501, ""), (502, "again " * 40), (506, f"{items[6][1]} {items[6][1]} {items[6][1]}"), (503, items[0][1][:-1]), (504, sentence(rng, 5000) + " " + items[3][1]), (505, items[4][1]), (505, items[4][1]), (None, items[5][1])]
    bench = spark.createDataFrame(items, "item_id long, text string")
    found = {(r.doc_id, r.item_id): (round(r.similarity, 9), r.start) for r in contaminated(docs_frame(spark, docs, extra=True), bench).collect()}
    want = {(i, j): (round(s, 9), at) for i, t in docs for j, x in items if t and x and j is not None and len(words(x)) >= 5 for s, at in [best_window(t, x)] if s >= 0.8}
    assert found == want
    assert contaminated(docs_frame(spark, []), bench).count() == 0
    assert contaminated(docs_frame(spark, docs[:3]), bench.limit(0)).count() == 0
    some = {(r.doc_id, r.item_id) for r in contaminated(docs_frame(spark, docs), bench, anchor_rows=40).collect()}
    assert some == want.keys()


def test_tables_of_items_have_a_file_for_each_core_at_most(spark, monkeypatch):
    from heavybox.llm import decontaminate

    rng, files, save = random.Random(8), {}, decontaminate.save_table

    def counted(df, name):
        files[name] = len((out := save(df, name)).inputFiles())
        return out

    monkeypatch.setattr(decontaminate, "save_table", counted)
    items = [(i, sentence(rng, 30)) for i in range(60)]
    docs = [(i, f"{sentence(rng, 20)} {items[i][1]} {sentence(rng, 9)}") for i in range(20)]
    before = {k: spark.conf.get(k) for k in ("spark.sql.shuffle.partitions", "spark.sql.adaptive.coalescePartitions.enabled")}
    try:
        for k, v in zip(before, ("40", "false"), strict=True):
            spark.conf.set(k, v)
        found = contaminated(docs_frame(spark, docs), spark.createDataFrame(items, "item_id long, text string"))
        assert {(r.doc_id, r.item_id) for r in found.collect()} == {(i, i) for i in range(20)}
    finally:
        for k, v in before.items():
            spark.conf.set(k, v)
    assert max(files[k] for k in ("item_shingles", "items", "anchors")) <= spark.sparkContext.defaultParallelism
    assert "stretches" not in files  # read once, so not written


def test_contaminated_finds_items_with_their_parts_in_another_order(spark):
    rng = random.Random(15)
    one, two, three = (" ".join(f"{c}{i}" for i in range(22)) for c in "abc")
    again = " ".join(f"r{i % 7}" for i in range(30))
    items = [(0, f"{one} {two}"), (1, f"{one} {two} {three}"), (2, again), (3, sentence(rng, 400, 10**6))]
    long = items[3][1].split()
    docs = [(0, f"{sentence(rng, 90)} {two} {one} {sentence(rng, 70)}"), (1, f"{two} {one}"), (2, f"{sentence(rng, 3)} {three} {one} {two}"), (3, f"{two} {sentence(rng, 9)} {one}")]
    docs += [(4, " ".join(f"r{(i + 3) % 7}" for i in range(90))), (5, " ".join([sentence(rng, 500), *long[150:], *long[:150], sentence(rng, 30)])), (6, " ".join(long[200:]))]
    found = {(r.doc_id, r.item_id): r.similarity for r in contaminated(docs_frame(spark, docs), spark.createDataFrame(items, "item_id long, text string")).collect()}
    want = {(i, j): s for i, t in docs for j, x in items for s in [window_similarity(t, x)] if s >= 0.8}
    assert {(0, 0), (1, 0), (2, 1), (4, 2), (5, 3)} <= want.keys()
    assert found == pytest.approx(want)


# 3: toxicity


def test_maximal_segments_equal_brute_force():
    def brute(s):
        if not s or max(s) <= 0:
            return []
        best = max(((sum(s[a:b]), -(b - a), -a, a, b) for a in range(len(s)) for b in range(a + 1, len(s) + 1)))
        _, _, _, a, b = best
        left, right = brute(s[:a]), brute(s[b:])
        return [*left, (a, b), *((x + b, y + b) for x, y in right)]

    rng = random.Random(3)
    for _ in range(300):
        s = [rng.choice([-5, -4, -3, -2, -1, 1, 2, 3, 4]) + rng.random() / 1000 for _ in range(rng.randrange(0, 14))]
        assert [(a, b) for a, b, _ in X.maximal_segments(s)] == brute(s)


def toxic_corpus(n=900):
    rng = random.Random(9)
    rows, labels = [], []
    for i in range(n):
        w = sentence(rng, rng.randrange(20, 200)).split()
        toxic = i % 6 == 0
        if toxic:
            for _ in range(rng.randrange(1, 4)):
                w.insert(rng.randrange(len(w)), rng.choice(["idiot", "Scum,", f"trash{rng.choice(['er', 'ing', 'y', 'ed'])}"]))
        rows.append((i, " ".join(w)))
        labels.append((i, 1, int(toxic)))
    return rows, labels


def test_toxicity_learns_and_marks_passages(spark):
    rows, labels = toxic_corpus()
    odd = [(5000, None), (5001, ""), (5002, " \n"), (None, "you idiot"), (5003, sentence(random.Random(1), 30000)), (0, rows[0][1])]
    labelled = spark.createDataFrame([*labels, (1, 1, None), (None, 1, 1), (7, 0, 0)], "doc_id long, quality int, toxic int")
    docs = docs_frame(spark, rows + odd, extra=True)
    m = X.fit_toxicity(docs, labelled, usable=~X.held_out())
    out = X.score_toxicity(docs.drop("score"), m).toPandas()
    assert out.score.between(0, 1).all() and len(out) == len(rows) + len(odd)
    truth = {i: t for i, _, t in labels}
    test = [i for i in truth if zlib.crc32(str(i).encode()) % 5 == 0]
    by_id = dict(zip(out.doc_id, out.score))
    assert np.mean([(by_id[i] >= 0.5) == bool(truth[i]) for i in test]) > 0.97
    assert by_id[5000] < 0.5 and by_id[5001] < 0.5
    text = dict(rows)
    for r in out.itertuples():
        if r.doc_id in truth and truth[r.doc_id] and r.score >= 0.5:
            cut = [text[r.doc_id].encode()[p["start"] : p["end"]].decode().lower() for p in r.passages]
            assert any(w in c for c in cut for w in ("idiot", "scum", "trash"))


def brute_scores(rows, label, to_score):
    """The model's definition in plain Python: every text's score."""

    def split(t):
        return re.findall(rb"[0-9a-z\x80-\xff]+", re.sub(rb"[A-Z]", lambda m: m[0].lower(), (t or "").encode()))

    def features(w):
        return [("w", w), *((n, w[:n]) for n in range(3, 9) if len(w) > n)]

    count = defaultdict(lambda: [0, 0])
    for i, t in rows:
        if i in label:
            for f in {f for w in split(t) for f in features(w)}:
                count[f][1 - label[i]] += 1
    t, c = (sum(x[k] for x in count.values()) for k in (0, 1))
    weight = 0.1 * (t + c)
    score = {}
    for f, (x, y) in count.items():
        prior = (x + y) * weight / (t + c)
        delta = math.log((x + prior) / (t + weight - x - prior)) - math.log((y + prior) / (c + weight - y - prior))
        left = abs(delta) - 3 * math.sqrt(1 / (x + prior) + 1 / (y + prior))
        if left > 0:
            score[f] = math.copysign(left, delta)
    mass = [(s - 0.02, count[f][1] + 1 / len(score)) for f, s in score.items()]
    mass.append((-0.02, max(1.0, c - sum(count[f][1] for f in score))))
    whole = sum(m for _, m in mass)
    lo, hi = 1e-9, 100.0
    for _ in range(200):
        mid = (lo + hi) / 2
        lo, hi = (mid, hi) if sum(m / whole * math.exp(min(700, mid * s)) for s, m in mass) < 1 else (lo, mid)

    def evidence(text):
        s = []
        for w in split(text):
            found = [score[f] for f in features(w) if f in score]
            s.append((max(found, key=abs) if found else 0.0) - 0.02)
        size = math.log(max(len(s), 1))
        run = np.concatenate([[0], np.cumsum(s)])

        def segments(a, b):
            if a >= b or max(s[a:b]) <= 0:
                return []
            d = run[None, a + 1 : b + 1] - run[a:b, None]
            d[np.tril_indices(b - a, -1)] = -np.inf
            i, j = np.unravel_index(np.argmax(d), d.shape)
            return [float(d[i, j]), *segments(a, a + i), *segments(a + j + 1, b)]

        strong = [lo * x - size for x in segments(0, len(s))]
        significant = [x for x in strong if -x < math.log(0.05)]
        return max(-64.0, min(256.0, sum(significant) if significant else max([-size, *strong])))

    x = np.array([(math.floor(evidence(t) * 8) + 0.5) / 8 for i, t in rows if i in label])
    y = np.array([label[i] for i, _ in rows if i in label])
    beta, ridge = np.array([math.log((y.sum() + 0.5) / ((1 - y).sum() + 0.5)), 0.0]), 1e-3
    design = np.stack([np.ones(len(x)), x], 1)
    for _ in range(200):
        q = 1 / (1 + np.exp(-design @ beta))
        step = np.linalg.solve(design.T @ (design * (q * (1 - q))[:, None]) + ridge * np.eye(2), design.T @ (y - q) - ridge * beta)
        beta = beta + step * min(1.0, 5 / max(abs(step).max(), 1e-12))
    return [1 / (1 + math.exp(-(beta[0] + beta[1] * evidence(t)))) for t in to_score]


def test_toxicity_scores_equal_brute_force(spark):
    rows, labels = toxic_corpus(240)
    rng = random.Random(2)
    rows = [(i, f"{t} {rng.choice(['nice', 'Kind', 'gut'])}-{rng.choice(['mild', 'idiots', 'friendly'])}" if i % 3 else t) for i, t in rows]
    texts = [t for _, t in rows] + ["", None, "You IDIOT! trashing", "Grüße, Scum"]
    label = {i: t for i, _, t in labels if i % 4}
    m = X.fit_toxicity(docs_frame(spark, rows), spark.createDataFrame(list(label.items()), "doc_id long, toxic int"))
    got = {r.doc_id: r.score for r in X.score_toxicity(docs_frame(spark, list(enumerate(texts))), m).collect()}
    want = dict(enumerate(brute_scores(rows, label, texts)))
    assert got == pytest.approx(want, abs=1e-6)
    assert max(want.values()) > 0.9 and min(want.values()) < 0.1


def test_rows_without_an_id_are_not_held_out(spark):
    got = docs_frame(spark, [(None, "x"), (5, "y"), (6, "z"), (8, "z")]).select("doc_id", X.held_out().alias("h")).collect()
    assert {(r.doc_id, r.h) for r in got} == {(i, i is not None and zlib.crc32(str(i).encode()) % 5 == 0) for i in (None, 5, 6, 8)}


def test_toxicity_without_labels(spark):
    rows, labels = toxic_corpus(30)
    docs = docs_frame(spark, rows)
    none = spark.createDataFrame([], "doc_id long, toxic int")
    assert {round(r.score, 6) for r in X.score_toxicity(docs, X.fit_toxicity(docs, none)).collect()} == {0.0}
    ones = spark.createDataFrame([(i, 1) for i in range(5)], "doc_id long, toxic int")
    assert {round(r.score, 6) for r in X.score_toxicity(docs, X.fit_toxicity(docs, ones)).collect()} == {1.0}
    assert X.score_toxicity(docs_frame(spark, []), X.fit_toxicity(docs_frame(spark, []), none)).count() == 0


# 5: top-k


@pytest.mark.parametrize("dims", [3, 17])
def test_top_k_equals_brute_force(spark, dims):
    rng = random.Random(dims)
    rows = [(i, [rng.choice([0.0, 0.0, rng.uniform(-2, 2), 0.5]) for _ in range(dims)], "x", 1) for i in range(300)]
    rows += [(400 + i, rows[7][1], "x", 1) for i in range(40)]
    rows += [(500, None, "x", 1), (550, [], "x", 1), (600, [None] * dims, "x", 1), (650, [float("nan")] * dims, "x", 1), (700, [float("inf")] + [0.0] * (dims - 1), "x", 1), (None, rows[0][1], "x", 1), (50, rows[50][1], "x", 1)]
    frame = spark.createDataFrame(rows, "vec_id long, embedding array<float>, id string, v int")
    f32 = {i: [math.floor(256 * float(np.float32(c))) for c in v] for i, v, *_ in rows if i is not None and i < 500 and v}
    want = []
    for q in (i for i in f32 if i % 50 == 0):
        s = sorted((-sum(a * b for a, b in zip(f32[q], f32[c])), c) for c in f32 if c != q)[:5]
        want += [(q, r + 1, c, -x) for r, (x, c) in enumerate(s)]
    got = exact_top_k(frame.dropDuplicates(["vec_id"]), F.col("vec_id") % 50 == 0, block_rows=64, query_rows=3, groups=3)
    assert sorted(tuple(r) for r in got.collect()) == sorted(want)
    assert exact_top_k(frame.limit(0), F.col("vec_id") % 50 == 0).count() == 0
    assert exact_top_k(frame.where("vec_id < 3"), F.col("vec_id") == 1).count() == 2


def test_top_k_of_repeated_ids_and_unequal_lengths(spark):
    rng = random.Random(1)
    rows = [(i % 90, [rng.choice([0.0, rng.uniform(-3, 3)]) for _ in range(rng.randrange(1, 30))]) for i in range(140)]
    rows += [(200, [0.0] * 100_000 + [1.0]), (250, [2.0] * 100_001), (300, [0.0, 0.0])]
    ints = [(i, [math.floor(256 * x) for x in v]) for i, v in rows]
    want = []
    for q in sorted({i for i, _ in ints if i % 50 == 0}):
        scores = sorted((-sum(a * b for a, b in zip(v, w)), c) for i, v in ints if i == q for c, w in ints if c != q)[:5]
        want += [(q, r + 1, c, -x) for r, (x, c) in enumerate(scores)]
    frame = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = exact_top_k(frame, F.col("vec_id") % 50 == 0, block_rows=32, query_rows=2, groups=3)
    assert sorted(tuple(r) for r in got.collect()) == sorted(want)


# 6: near duplicates


def brute_components(rows, k, num, den):
    sets = {}
    for n, (i, t) in enumerate(rows):
        w = words(t)
        sets[n] = {tuple(w[j : j + k]) for j in range(max(1, len(w) - k + 1))} if w else set()
    root = {r[0]: r[0] for r in rows if r[0] is not None}  # an id is one vertex

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a in sets:
        for b in sets:
            if a < b and rows[a][0] is not None and rows[b][0] is not None and sets[a] and sets[b]:
                inter = len(sets[a] & sets[b])
                if den * inter >= num * (len(sets[a]) + len(sets[b]) - inter):
                    x, y = find(rows[a][0]), find(rows[b][0])
                    root[max(x, y)] = min(x, y)
    return [(i, len(sets[n]), None if i is None else find(i), True if i is None else find(i) == i) for n, (i, _) in enumerate(rows)], sets


@pytest.mark.parametrize("k,num", [(3, 85), (5, 80)])
def test_near_duplicates_equal_brute_force(spark, k, num):
    rng = random.Random(k)
    rows = corpus(seed=k)
    base = sentence(rng, 120).split()
    for i in range(60):  # a large group around a text that has no copy of its own, and chains away from it
        w = list(base)
        for _ in range(i % 7):
            w[rng.randrange(len(w))] = f"v{i}"
        rows.append((1000 + i, " ".join(w)))
    chain = list(base)
    for i in range(12):
        chain[rng.randrange(len(chain))] = f"c{i}"
        rows.append((2000 + i, " ".join(chain)))
    want, _ = brute_components(rows, k, num, 100)
    got = sorted((tuple(r) for r in near_duplicates(docs_frame(spark, rows, extra=True), shingle=k, similarity=(num, 100)).collect()), key=str)
    assert got == sorted(want, key=str)
    assert near_duplicates(docs_frame(spark, []), shingle=k).count() == 0


def test_an_id_with_several_texts_joins_their_components(spark):
    rng = random.Random(4)
    a, b, c = (sentence(rng, 60, 3000) for _ in range(3))
    rows = [(3, a), (5, a), (5, b), (9, b), (9, b), (12, c), (11, c + " x"), (20, ""), (20, sentence(rng, 30)), (None, a), (30, a.upper()), (31, "q"), (31, None)]
    rows += [(40 + rng.randrange(12), rng.choice([sentence(rng, 40, 9000), a, c])) for _ in range(40)]
    want, _ = brute_components(rows, 3, 85, 100)
    assert {w[2] for w in want if w[0] in (3, 5, 9)} == {3}
    got = [tuple(r) for r in near_duplicates(docs_frame(spark, rows), shingle=3, similarity=(85, 100)).collect()]
    assert sorted(got, key=str) == sorted(want, key=str)
    # by text: no text is lost when the rows that aren't kept go
    alone = near_duplicates(docs_frame(spark, rows[:5]), shingle=3, similarity=(85, 100), by_text=True).collect()
    assert sorted((r.doc_id, r.component_id, r.kept) for r in alone) == [(3, 3, True), (5, 3, False), (5, 5, True), (9, 5, False), (9, 5, False)]
    assert len({r.text_hash for r in alone}) == 2


def test_components_of_chains_and_stars(spark):
    pairs = [(i, i + 1) for i in range(40)] + [(100, 100 + i) for i in range(1, 30)] + [(129, 40), (7, 7), (None, 3), (500, 501), (501, 500)]
    got = {r.node: r.component for r in connected_components(spark.createDataFrame(pairs, "a long, b long")).collect()}
    want = {i: 0 for i in [*range(41), *range(100, 130)]} | {500: 500, 501: 500}
    assert got == want


# 7: WARC


def test_warc_round_trip(spark, tmp_path):
    same = "<p>same</p>"
    rows = [(i, f"http://h/{i}", f"<html>é{i}</html>" * (i % 5)) for i in range(50)] + [(100, "u", same), (101, "u", same), (101, "u2", same), (90, "u", same), (200, None, None), (201, "a b\r\nX: y", ""), (None, "n", same), (300, "u", "x" * 3_000_000)]
    frame = spark.createDataFrame([(*r, "x") for r in rows], "page_id long, url string, html string, sha string")
    for least in (0, 5):
        folder = str(tmp_path / f"w{least}")
        manifest = W.write_warc(frame, folder, min_revisit=least, archive_bytes=5000)
        assert manifest.count() > 3
        last = defaultdict(int)
        for i, _, h in rows:
            if i is not None and len((h or "").encode()) >= least:
                last[h or ""] = max(last[h or ""], i)
        want = []
        for i, _, h in rows:
            b = (h or "").encode()
            first = last.get(h or "") if i is not None and len(b) >= least else None
            revisit = first is not None and first != i
            want.append((i, len(b), W.digest(b), "revisit" if revisit else "response", first if revisit else None, None if revisit else b))
        back = W.read_warc(spark, manifest)
        got = [(r.page_id, r.payload_bytes, r.payload_digest, r.record_type, r.refers_to, None if r.payload is None else bytes(r.payload)) for r in back.collect()]
        assert sorted(got, key=str) == sorted(want, key=str)
    assert W.read_warc(spark, W.write_warc(frame.limit(0))).count() == 0
    assert W.digest(b"") == "3I42H3S6NNFQ2MSVX7XZKYAYSCX5QBYJ"


def test_broken_archives_are_found():
    good = W.encode_record(1, "u", b"payload" * 100, None)
    data = W.gzip_member(good) + W.gzip_member(W.encode_record(2, "u", b"", None))
    assert [r["page_id"] for r in W.read_archive(io.BytesIO(data))] == [1, 2]
    import gzip

    assert gzip.decompress(data).count(b"WARC/1.1") == 2
    for bad in (data[:50], W.gzip_member(good.replace(b"payloadp", b"payloadq", 1)), W.gzip_member(good[:-2]), W.gzip_member(good + b"x"), W.gzip_member(b"WARC/1.1\r\nno"), W.gzip_member(good.replace(b"Content-Length: 7", b"Content-Length: 9"))):
        with pytest.raises((W.WarcError, zlib.error)):
            list(W.read_archive(io.BytesIO(bad)))


# 10: lines


def brute_lines(rows):
    blank = " \t\n\v\f\r"
    low = lambda s: "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in s)
    where = defaultdict(set)
    for i, t in rows:
        for x in (t or "").split("\n"):
            key = low(x.strip(blank))
            if len(key) >= 20:
                where[key].add(i)
    out = []
    for i, t in rows:
        lines = (t or "").split("\n")
        kept = []
        for x in lines:
            docs = where.get(low(x.strip(blank)), set())
            known = [d for d in docs if d is not None]
            if len(docs) >= 3 and known and i != max(known):
                continue
            kept.append(x)
        out.append((i, len(lines), len(lines) - len(kept), hashlib.sha256("\n".join(kept).encode()).hexdigest()))
    return out


@pytest.mark.parametrize("segment", [1 << 16, 64, 4])
def test_lines_equal_brute_force(spark, segment):
    rows = corpus()
    rows += [(None, f"{i}\nA line that MANY documents share with others") for i in range(9)] + [(411, f"a text of its own with the number {i % 3}") for i in range(6)]
    out = dedup_lines(docs_frame(spark, rows, extra=True), segment_keys=segment)
    got = [(r.doc_id, r.n_lines, r.n_dropped, hashlib.sha256(r.kept.encode()).hexdigest()) for r in out.collect()]
    assert sorted(got, key=str) == sorted(brute_lines(rows), key=str)
    assert dedup_lines(docs_frame(spark, [])).count() == 0


def test_false_suspects_stay_few_at_any_load(spark):
    """As many keys as 4000 segments are made for; one line is in every document, so its segment is in many places."""
    rng = random.Random(5)
    rows = [(i, "\n".join([*(sentence(rng, 12, 10**6) for _ in range(100)), "the one line that all of the documents share"])) for i in range(300)]
    found = suspects(docs_frame(spark, rows), segment_keys=8).collect()
    by_hash = Counter(r.h for r in found)
    assert max(by_hash.values()) == 300
    assert len(found) - 300 < 0.05 * 300 * 100


def test_blooms_miss_no_repeat():
    rng = np.random.default_rng(1)
    h = rng.integers(0, 2**63, 4000).astype(np.uint64)
    pair = BloomPair(16)
    pair.add(h)
    pair.add(h[:500])
    pair.add(h[3900:], np.ones(100, bool))
    from heavybox.llm.line_dedup import _positions

    hit = np.ones(len(h), bool)
    for p in _positions(h, 16):
        hit &= pair.twice[p]
    assert hit[:500].all() and hit[3900:].all() and hit[500:3900].mean() < 0.05
