import random
import re

from arrivalcast.llm import urlfilter


def brute(pages, labels=None, threshold=0.8):
    """page -> (host, path, rule, verdict), following the docstrings step by step."""
    rows = []
    for i, url in pages:
        m = re.match(r"(?s).*?://([^/?#]*)([^?#]*)", url or "")
        host = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in m[1]) if m else ""
        path = m[2] if m else ""
        fits = [r for r in urlfilter.RULES if (host == r[1] or host.endswith("." + r[1])) and path.startswith(r[2])]
        best = max(fits, key=lambda r: len(r[1] + r[2]), default=None)
        segs = []
        for s in [s for s in path.split("/") if s]:
            segs.append("*n" if re.fullmatch(r"[0-9]+(\.[A-Za-z0-9_]{1,5})?", s) else "*d" if re.fullmatch(r"[0-9]{4}-[0-9]{1,2}(-[0-9]{1,2})?", s) else "*h" if re.fullmatch(r"(?=.*[0-9])[0-9a-fA-F-]{8,}", s) else s)
        segs = tuple(segs if len(segs) <= 8 else [*segs[:8], "/".join(segs[8:])])
        bad = (labels or {}).get(i, None if best is None else int(best[0] == "block"))
        rows.append((i, host, path, best, segs, bad))
    places = {(k, r[1]): () for k, r in enumerate(rows) if r[1]}  # row -> template so far
    for level in range(9):
        below = {}
        for (k, h), t in places.items():
            if len(rows[k][4]) > level:
                below.setdefault((h, t), []).append(rows[k][4][level])
        wild = {b for b, v in below.items() if len(set(v)) > 20 and len(set(v)) > len(v) * 0.1}
        places = {(k, h): (*t, "*" if (h, t) in wild else rows[k][4][level]) if len(rows[k][4]) > level else t for (k, h), t in places.items()}
    stats = {}
    for (k, h), t in places.items():
        if rows[k][5] is not None:
            for d in range(len(t) + 1):
                x = stats.setdefault((h, t[:d]), [0, 0])
                x[0] += 1
                x[1] += rows[k][5]
    group = {}
    for (h, t), (known, hits) in stats.items():
        if t:
            sisters = [v for (g, u), v in stats.items() if g == h and len(u) == len(t) and u[:-1] == t[:-1]]
            p = sum(b for _, b in sisters) / sum(a for a, _ in sisters)
            alike = [(a, b) for a, b in sisters if abs(p - b / a) <= 1.96 * (p * (1 - p) / a) ** 0.5]
            if (known, hits) in alike:
                known, hits = sum(a for a, _ in alike), sum(b for _, b in alike)
        group[h, t] = known, hits
    own = {(h, places[k, h]) for (k, h) in places if rows[k][5] is not None}
    out = []
    for k, (i, h, path, best, segs, _) in enumerate(rows):
        verdict = best[0] if best else "allow"
        if not best and h and (h, places[k, h]) in own:
            t, share = places[k, h], 0.5
            for d in range(len(t) + 1):
                a, b = group[h, t[:d]]
                share = (b + 2 * share) / (a + 2)
            verdict = "block" if share >= threshold else "allow"
        out.append((str(i), h, path, best and best[1] + best[2], verdict))
    return sorted(out, key=str)


def test_matches_brute_force(spark):
    rng = random.Random(8)
    hosts = ["a.example.com", "EXAMPLE.com", "b.example.net", "xnet", "net", "c.org", "spam.info"]
    pages = [(None, None), (None, "no scheme /en/"), (1, "http://"), (1, "http://com/en/x"), (2, "x://y://z/en/"), (3, "http://q.com/" + "a/" * 12)]
    for i in range(1500):
        path = "/".join(["", rng.choice(["en", "de", "es", "fr", f"w{rng.randrange(9)}"]), rng.choice([str(rng.randrange(9999)), f"{rng.randrange(99)}.html", "2024-01-02", "deadbeef01", "page", f"t{rng.randrange(400)}"])])
        pages.append((i + 10, f"https://{rng.choice(hosts)}{path}{rng.choice(['', '?a=/en/', '#top', '/'])}"))
    pages += [(5000 + i, f"http://deep.info/a/{'b' if i % 3 else 'c'}/u{i}/{rng.choice(['x', 'y'])}" + "/z" * (i % 12)) for i in range(200)]
    labels = {i: int("/y" in u or "spam" in u and "/fr" in u or i % 50 == 0) for i, u in pages if i and i > 10 and rng.random() < 0.5}
    df = spark.createDataFrame([(*p, "x") for p in pages], "page_id long, url string, host string")
    read = lambda d: sorted(((str(r.page_id), r.host, r.path, r.rule, r.verdict) for r in d.collect()), key=str)
    assert read(urlfilter.judge(df)) == brute(pages)
    got = read(urlfilter.judge(df, labels=spark.createDataFrame(list(labels.items()), "page_id long, bad int")))
    assert got == brute(pages, labels)
    assert any(r[3] is None and r[4] == "block" for r in got)
    assert urlfilter.judge(df.limit(0)).count() == 0


def test_wildcards_belong_to_one_branch(spark):
    """Many children below /user are one wildcard, the few below /news stay apart, though both lie at one depth."""
    from pyspark.sql import functions as F

    urls = [f"http://h/user/name{i}x/{'ads' if i % 2 else 'about'}" for i in range(100)] + [f"http://h/news/{s}" for s in ("sport", "art") for _ in range(30)]
    host, path = urlfilter.split_url(F.col("url"))
    rows = spark.createDataFrame([(u,) for u in urls], "url string").select(host.alias("host"), urlfilter.segments(path).alias("segs"), F.lit(0).alias("known"), F.lit(0).alias("bad"))
    got = {tuple(r.template) for r in urlfilter.templates(rows).select("template").distinct().collect()}
    assert got == {("user", "*", "ads"), ("user", "*", "about"), ("news", "sport"), ("news", "art")}


def test_labels_below_a_wildcard_judge_pages_without_one(spark):
    pages = [(i, f"http://h.info/user/name{i}x/{'ads' if i % 2 else 'about'}") for i in range(200)]
    labels = [(i, i % 2) for i in range(60)]
    got = urlfilter.judge(spark.createDataFrame(pages, "page_id long, url string"), labels=spark.createDataFrame(labels, "page_id long, bad int"))
    verdicts = {r.page_id: r.verdict for r in got.collect()}
    assert all(verdicts[i] == ("block" if i % 2 else "allow") for i, _ in pages)
