"""The pipeline against its stages done by brute force."""

import re

from pyspark.sql import functions as F

import corpus_pipeline
from gridpulse.llm import lattice


def test_stages_are_the_dealt_ones():
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality_rules", "near_duplicates", "decontamination", "secret_scan", "piece_encoding"]


def _words(t):
    return re.findall(r"[^\x20\x09-\x0D]+", t or "")


def _bad(words):
    """The quality rules by windows, without suffix arrays."""
    def repeated(n):
        seen, out = {}, set()
        for i in range(len(words) - n + 1):
            g = tuple(words[i : i + n])
            if g in seen:
                out |= {*range(i, i + n), *range(seen[g], seen[g] + n)}
            else:
                seen[g] = i
        return out

    return len(words) < 50 or 100 * len(repeated(3)) > 50 * len(words) or len(repeated(12)) > 0.35 * len(words) or bool(repeated(101))


def test_pipeline_equals_brute_force(spark, duck, sf_dir):
    docs = duck.execute("SELECT doc_id, text FROM documents ORDER BY doc_id").fetchall()
    left = [(d, t) for d, t in docs if not _bad(_words(t))]
    sets = {}
    for d, t in left:
        w = t.encode().lower().split()
        sets[d] = {tuple(w[i : i + 5]) for i in range(len(w) - 4)}
    root = {d: d for d in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    ids = list(sets)
    for i, a in enumerate(ids):
        for b in ids[:i]:
            if 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]):
                x, y = sorted((find(a), find(b)))
                root[y] = x
    left = [(d, t) for d, t in left if find(d) == d]
    items = [t for (t,) in duck.execute("SELECT text FROM benchmark").fetchall()]
    clean = lambda t: [w for w in (x.strip("!\"#$%&'()*+,-./:;<=>?@[\\]^_`{|}~").lower() for x in t.split()) if w]
    grams = [(len(w), {tuple(w[i : i + 5]): i for i in range(len(w) - 4)}) for w in map(clean, items)]

    def leaks(t):
        w = clean(t)
        own = {tuple(w[i : i + 5]) for i in range(len(w) - 4)}
        return any(len({p for g, i in found.items() if g in own for p in range(i, i + 5)}) >= 0.5 * n for n, found in grams)

    left = {d: t for d, t in left if not leaks(t)}
    got = {r["doc_id"]: r for r in corpus_pipeline.run(spark, sf_dir).collect()}
    assert set(got) == set(left)
    assert all(r["lossless"] for r in got.values())
    keyword = re.compile(r"(?:password|passwd|secret|token|api_?key)[\"']?\x20*[:=]\x20*[\"']?([A-Za-z0-9+/_.=-]+)", re.I | re.A)
    for d, r in got.items():
        assert ("[SECRET]" in r["text"]) or r["text"] == left[d]
        assert not any(len(m[1]) >= 8 for m in keyword.finditer(r["text"])) and not re.search(r"[0-9a-f]{32}", r["text"])
        assert r["n_chars"] == len(r["text"])


def test_stages_take_odd_and_no_rows(spark, sf_dir):
    odd = spark.createDataFrame([(1, None, None, None, None, 1), (2, "", "", "", 0, 2), (None, "a b " * 40, "x", "y", 1, 3), (4, "x" * 5000, "x", "y", 5000, 4)], "doc_id bigint, text string, lang string, source string, n_chars bigint, spans int")
    for name, stage in corpus_pipeline.STAGES:
        for rows in (odd, odd.where("false")):
            out = stage(spark, rows, sf_dir)
            assert out.count() <= rows.count()
            if name != "piece_encoding":
                assert out.columns == rows.columns, name
            else:
                assert set(rows.columns) <= set(out.columns)
    kept = lattice.stage(spark, odd, sf_dir).where(F.col("lossless")).count()
    assert kept == 4
