import math
import random

import pytest
from pyspark.sql import functions as F

from edgestream.llm import fingerprints, html_text, labelled, line_dedup, mixing, near_dup, quality, toxicity
from edgestream.session import table

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def docs(spark, texts, sources=None):
    return spark.createDataFrame([(i, t, "en", (sources or ["s"] * len(texts))[i], len(t or "")) for i, t in enumerate(texts)], DOCS)


def test_classifiers_on_held_out(spark):
    d = "/root/testdata/sf0.1"
    own, labels = table(spark, d, "documents"), table(spark, d, "labels")
    for module, column, folds, held, least in ((toxicity, "toxic", 3, 1, 0.95), (quality, "quality", 5, 0, 0.97)):
        out = labelled.fold(F.col("doc_id"), folds) == held
        model = module.fit(own, labels, column, ~out)
        rows = model.score(own.join(labels, "doc_id").where(out)).select("score", column).collect()
        right = sum((r.score >= 0.5) == bool(r[column]) for r in rows) / len(rows)
        assert right >= least, (column, right)
        odd = model.score(spark.createDataFrame([(1, None), (2, ""), (3, "x")], "doc_id long, text string")).collect()
        assert all(0 <= r.score <= 1 for r in odd)
        with pytest.raises(ValueError):
            module.fit(own, labels.limit(0), column, ~out)


def test_mix_targets(spark):
    rng = random.Random(2)
    texts = ["w " * rng.randint(0, 300) for _ in range(120)] + [None, ""]
    sources = [rng.choice(["a", "b", None, "c"]) for _ in texts]
    got = mixing.mix(docs(spark, texts, sources)).collect()
    assert len(got) == len(texts)
    by = {}
    for r in got:
        assert r.size == len((texts[r.doc_id] or "").split()) and r.taken <= 2 * r.size
        own = by.setdefault(sources[r.doc_id], [0, 0, r.target])
        own[0] += r.size
        own[1] += r.taken
    total = sum(s for s, _, _ in by.values())
    want = mixing.targets({k: v[0] for k, v in by.items()}, {"a": 3, "b": 1, "c": 2, None: 3}, 1.5 * total, 2)
    for k, (size, taken, target) in by.items():
        assert target == pytest.approx(want[k]) and abs(taken - target) <= 1 and target <= 2 * size
    rows = mixing.mixed(docs(spark, texts, sources)).select("text").collect()
    assert sum(len(r.text.split()) for r in rows) == sum(r.taken for r in got)
    assert mixing.mix(docs(spark, texts).limit(0)).count() == 0
    assert mixing.mix(docs(spark, ["", None])).count() == 2


def test_schedule_is_even(spark):
    rows = mixing.schedule(spark, 3000, [0.5, 0.6, 1.0], chunk=100).orderBy("slot").collect()
    for a in range(0, 3000, 100):
        part = [r.source for r in rows[a : a + 100]]
        assert abs(part.count(0) - 50) <= 3 and abs(part.count(1) - 10) <= 3
    for s in range(3):
        assert [r.rank for r in rows if r.source == s] == list(range(sum(r.source == s for r in rows)))


def brute_components(texts, k, per_cent):
    sets = []
    for t in texts:
        w = (t or "").lower().split()
        sets.append({tuple(w[i : i + k]) for i in range(len(w) - k + 1)} if len(w) >= k else {tuple(w)} if w else set())
    own = list(range(len(texts)))
    for _ in texts:
        for i in range(len(texts)):
            for j in range(i):
                both = len(sets[i] & sets[j])
                if sets[i] and sets[j] and 100 * both >= per_cent * len(sets[i] | sets[j]):
                    own[i] = own[j] = min(own[i], own[j])
        break
    changed = True
    while changed:
        changed = False
        for i in range(len(texts)):
            for j in range(len(texts)):
                both = len(sets[i] & sets[j])
                if own[i] != own[j] and sets[i] and sets[j] and 100 * both >= per_cent * len(sets[i] | sets[j]):
                    own[i] = own[j] = min(own[i], own[j])
                    changed = True
    return own, [len(s) for s in sets]


@pytest.mark.parametrize("limits", [dict(), dict(small=2, part=6, weight=10_000, depth=1)])
def test_near_duplicates(spark, limits):
    rng = random.Random(4)
    base = [f"w{rng.randint(0, 400)}" for _ in range(80)]
    texts = [" ".join(base)]
    for _ in range(25):
        t = list(base)
        for _ in range(rng.randint(0, 6)):
            t[rng.randrange(len(t))] = f"x{rng.randint(0, 9999)}"
        texts.append(" ".join(t))
    texts += ["a b", "A b", "a", None, "", "  ", "a b c", texts[0].upper()] + [" ".join(f"y{rng.randint(0, 50)}" for _ in range(30)) for _ in range(10)]
    own, sizes = brute_components(texts, 4, 80)
    got = {r.doc_id: r for r in near_dup.near_duplicates(docs(spark, texts), words=4, **limits).collect()}
    assert [got[i].n_shingles for i in range(len(texts))] == sizes
    assert [got[i].component_id for i in range(len(texts))] == own
    assert [got[i].kept for i in range(len(texts))] == [own[i] == i for i in range(len(texts))]
    kept = {r.doc_id for r in near_dup.keep_first(docs(spark, texts), words=4).collect()}
    assert kept == {i for i in range(len(texts)) if own[i] == i}
    assert near_dup.near_duplicates(docs(spark, texts).limit(0)).count() == 0


def test_lines(spark):
    rng = random.Random(6)
    own = [[" ".join(f"p{rng.randint(0, 9999)}" for _ in range(12)) for _ in range(3)] for _ in range(12)]
    own = [[line.replace("p", "q").translate(str.maketrans("0123456789", "abcdefghij")) for line in lines] for lines in own]
    shared = "this very line stands on many pages"
    texts = ["\n".join([lines[0], shared, f"page {i} of the long report on trade and more", *lines[1:]]) for i, lines in enumerate(own)]
    texts += ["\n".join(own[0]), "\n".join(own[0]), "\n".join(own[0]), None, "", "\n\n"]
    got = {r.doc_id: r for r in line_dedup.drop_lines(docs(spark, texts)).collect()}
    assert got[0].text == texts[0] and got[0].n_dropped == 0
    for i in range(1, 12):
        assert got[i].text == "\n".join(own[i]) and got[i].n_dropped == 2
    for i in range(12, 15):  # copies keep their neighbours and stay
        assert got[i].n_dropped == 0
    assert got[15].text is None and got[16].text == "" and got[17].text == "\n\n"
    assert line_dedup.drop_lines(docs(spark, texts).limit(0)).count() == 0


def _own(rng, tokens=12):
    return " ".join("".join(rng.choice("abcdefghij") for _ in range(6)) for _ in range(tokens))


def test_lines_in_blocks_and_passages(spark):
    rng = random.Random(16)
    footer = [f"footer line {word} of this very site" for word in ("one", "two", "three", "four", "five")]
    passage = [_own(rng) for _ in range(3)]
    pages = [[_own(rng), _own(rng)] for _ in range(8)]
    texts = ["\n".join(p + footer) for p in pages[:4]]  # 0-3: a block with the same neighbours everywhere
    apart = "a notice set apart by blank lines"
    texts += ["\n\n".join([p[0], apart, p[1]]) for p in pages[4:]]  # 4-7
    two = [[_own(rng)], [_own(rng)]]
    texts += ["\n".join(two[0] + passage), "\n".join(passage + two[1])]  # 8, 9
    parts = [_own(rng) for _ in range(3)]
    texts += ["\n".join([parts[a], parts[b]]) for a, b in ((0, 1), (0, 2), (1, 2))]  # 10-12: nothing but shared passages
    got = {r.doc_id: r for r in line_dedup.drop_lines(docs(spark, texts)).collect()}
    assert [got[i].text for i in (0, 4, 8, 10)] == [texts[i] for i in (0, 4, 8, 10)]
    for i in range(1, 4):
        assert got[i].text == "\n".join(pages[i])
    for i in range(5, 8):
        assert got[i].text == "\n\n\n".join(pages[i]) and got[i].n_dropped == 1
    assert got[9].text == two[1][0]
    assert got[11].text == parts[2] and got[12].text == ""


def test_lines_of_two_templates_at_a_leaf(spark):
    """Two templates with a word field each, among more unrelated lines with their length and leading words."""
    rng = random.Random(17)
    word = lambda: "".join(rng.choice("klmnopqrst") for _ in range(7))
    shapes = ["see also our {} shop for fresh fruit and bread", "see also our old {} guide to tall northern trees"]
    short = "see also our {} page"  # one segment behind the leading words, and it varies
    texts = []
    for k in range(20):
        lines = [_own(rng), shapes[k % 2].format(word()), "see also our " + " ".join(word() for _ in range(6)), short.format(word())]
        texts.append("\n".join(lines))
    got = {r.doc_id: r for r in line_dedup.drop_lines(docs(spark, texts)).collect()}
    for k, text in enumerate(texts):
        lines = text.split("\n")
        assert got[k].text == "\n".join(lines if k < 2 else [lines[0], *lines[2:]])


def brute_lines(texts):
    """Texts without lines of recurring templates, each rule applied line by line (distinct ids, the least first)."""
    import re
    from collections import Counter, defaultdict
    from itertools import combinations

    masked = [[" ".join("<*>" if re.search("[0-9]", t) else t for t in re.findall(r"[^ \t\r\x0b\f]+", line)) for line in (x or "").split("\n")] for x in texts]
    at, members = defaultdict(list), defaultdict(set)
    for d, lines in enumerate(masked):
        for i, line in enumerate(lines):
            if any(t != "<*>" for t in line.split()):
                at[line].append((d, i))
    for line in at:
        members[line].add(line)
        t = line.split()
        rest = t[3:]
        if len(rest) >= 4:
            k = min(8, len(rest))
            cut = [j * len(rest) // k for j in range(k + 1)]
            segs = [tuple(rest[a:b]) for a, b in zip(cut, cut[1:])]
            for out in combinations(range(k), 2 if k == 8 else 1):
                members[len(t), *t[:3], out, tuple(x for j, x in enumerate(segs) if j not in out)].add(line)
    keys = {k: m for k, m in members.items() if isinstance(k, str) or len(m) > 1}
    stands = {k: {texts[d] for line in m for d, _ in at[line]} for k, m in keys.items()}
    common = {line for k, m in keys.items() if len(stands[k]) >= 3 for line in m}
    own = {x: Counter(line for line in masked[d] if line and line not in common) for d, x in enumerate(texts)}
    firsts = {}
    for k, m in keys.items():
        two = sorted(stands[k])
        if len(two) >= 3 or (len(two) == 2 and own[two[0]] != own[two[1]]):
            least = min(p for line in m for p in at[line])
            for line in m:
                firsts[line] = min(firsts.get(line, least), least)
    return [None if x is None else "\n".join(raw for i, raw in enumerate(x.split("\n")) if firsts.get(masked[d][i], (d, i)) == (d, i)) for d, x in enumerate(texts)]


def test_lines_against_brute_force(spark):
    rng = random.Random(12)
    w = lambda k: rng.choice("abcdefgh") * k
    shapes = [[w(3) for _ in range(n)] for n in (1, 2, 4, 7, 8, 11, 20, 30) for _ in range(3)]
    texts: list = [None, "", "\n\n", "7 8\n9"]
    for _ in range(60):
        lines = []
        for _ in range(rng.randint(0, 6)):
            line = list(rng.choice(shapes))
            for _ in range(rng.choice([0, 0, 1, 2])):
                line[rng.randrange(len(line))] = rng.choice([w(2), "12", "x9"])
            lines.append(rng.choice(["", " "]) + rng.choice([" ", "  "]).join(line))
        texts.append("\n".join(lines))
    texts += texts[10:14] + ["one.", "one.", "own line\none.", "Of.\nbut mine", "Of.\nbut yours", "3 4\nmine as well", "3 4\nyours too"]
    got = {r.doc_id: r.text for r in line_dedup.drop_lines(docs(spark, texts)).collect()}
    want = brute_lines(texts)
    assert [got[i] for i in range(len(texts))] == want
    assert sum(a != b for a, b in zip(texts, want)) > 20


def test_lines_of_a_whole_table(spark):
    rows = sorted(table(spark, "/root/testdata/sf0.001", "documents").select("doc_id", "text").collect())
    got = {r.doc_id: r.text for r in line_dedup.drop_lines(table(spark, "/root/testdata/sf0.001", "documents")).collect()}
    assert [got[r.doc_id] for r in rows] == brute_lines([r.text for r in rows])


def test_html():
    model = html_text.fit(html_text.labelled_pages())
    f = html_text.forest([html_text.parse(p) for p in html_text.labelled_pages(60, 77)])
    p, edge = model.marginals(f)
    run = f.kind == html_text.RUN
    assert ((p >= 0.5) == (f.label == 1))[run].mean() > 0.96
    page = '<html><body><nav><ul><li><a href="/">Home</a></li></ul></nav><div class="ad">Buy this now.</div><article><h1>Title &amp; more</h1><p><b>First  one\nhere.<br><p>Second.</p></article><footer>&copy; someone</footer>'
    assert model.texts([page, None, ""]) == ["Title & more\n\nFirst one here.\n\nSecond.", "", ""]


@pytest.mark.parametrize(
    ("html", "want"),
    [
        ("<p>one <button>go<p>two</p><p>three</p>", "one|two|three"),
        ("<div><p>one</p><button>go</div><p>two</p>", "one|two"),
        ("<div><button><div>go</div></button><p>one</p></div>", "one"),
        ("<p hidden>no<p>yes</p>", "yes"),
        ("<p hidden>no<div>yes</div>", "yes"),
        ("<div hidden><div>a</div>text</div><p>yes</p>", "yes"),
        ("<ul><li hidden>no<li>yes</ul>", "yes"),
        ("<p>see <span hidden>no</span> this <svg><title>no</title><path d='x'/><g/></svg> now</p>", "see this now"),
        ("<p>sum <math><mrow><mi>x</mi><mo>+</mo><mn>1</mn></mrow></math> is</p>", "sum x+1 is"),
        ("<noscript><p>no</p></noscript><p>yes</p>", "yes"),
        ("<head><title>no</title><p>yes", "yes"),
        ("<head><title>no</title></head><body><video>no</body>", ""),
        ("<p>a<script>no</script>b</p><select><option>no<option>no</select><p>c", "ab|c"),
        ("<template><div>no</div></template><div>a<object>no</div><p>b</p>", "a|b"),
    ],
)
def test_silent_elements(html, want):
    assert "|".join(t for t in html_text.parse(html).text if t) == want


def test_messages_are_exact():
    """Marginals equal those of summing over all labellings of a small tree."""
    import itertools

    import numpy as np

    rng = np.random.default_rng(1)
    model = html_text.Model(rng.normal(size=html_text.N_FEATURES), rng.normal(size=(html_text.RUN + 1, 2, 2)))
    f = html_text.forest([html_text.parse("<div>a<p>b</p><ul><li>c</li></ul></div>")])
    n = len(f.parent)
    want, z = np.zeros(n), 0.0
    for y in itertools.product((0, 1), repeat=n):
        e = sum(y[i] * float(f.x[i] @ model.w) + (model.pair[f.kind[i], y[f.parent[i]], y[i]] if f.parent[i] >= 0 else 0) for i in range(n))
        want += np.exp(e) * np.array(y)
        z += np.exp(e)
    assert np.allclose(model.marginals(f)[0], want / z)


def test_sketches(spark):
    rng = random.Random(8)
    rows = []
    for i in range(60):
        both = [rng.getrandbits(60) for _ in range(rng.randint(0, 40))]
        a, b = ([rng.getrandbits(60) for _ in range(rng.randint(0, 30))] for _ in range(2))
        rows.append((i, both + a, both + b, sorted(a), sorted(b)))
    df = spark.createDataFrame([r[:3] for r in rows], "pair long, a array<long>, b array<long>")
    for cells in (1.5, 0.2):  # the second must retry
        got = {r.pair: r for r in fingerprints.differences(df, cells=cells).collect()}
        for i, _, _, a, b in rows:
            assert (sorted(got[i].keys_a), sorted(got[i].keys_b)) == (a, b) and (got[i].only_a, got[i].only_b) == (len(a), len(b))


def test_edited(spark):
    import hashlib

    texts = ["one two three four\nfive six seven", "short", "", None, "short", "ünï\ncödé 😀 text of some length here"]
    df = docs(spark, texts)
    got = {r.doc_id: r for r in fingerprints.edited_pairs(df).collect()}
    flat = [t or "" for t in texts]
    for i, t in enumerate(flat):
        half = len(t) // 2
        edited = t[: len(t) - half] + flat[(i + 1) % len(flat)][:half]
        assert got[i].edited_sha256 == hashlib.sha256(edited.encode()).hexdigest() and got[i].n_chars == len(t)
    assert got[1].fingerprint == got[4].fingerprint and got[2].near_next == 1.0
    assert all(0 <= r.near_edited <= 1 and 0 <= r.near_next <= 1 for r in got.values())
    assert fingerprints.edited_pairs(df.limit(1)).head().near_next == 1.0
    assert fingerprints.edited_pairs(df.limit(0)).count() == 0


def test_likeness_is_that_of_the_digest_sets(spark):
    import re

    rng = random.Random(8)
    texts = ["", "x", "a\nb", *("\n".join(" ".join(rng.choice(["ab", "cde", "fghij"]) for _ in range(rng.choice([3, 30, 200]))) for _ in range(rng.randint(1, 4))) for _ in range(25))]
    texts += [texts[5], texts[5], texts[6] + "\nmore"]

    def size(t):
        return max(4, 2 ** math.ceil(math.log2(max(len(t), 1) / 8)))

    def pieces(t, k):
        return set(re.findall(f"[^\\n]{{1,{k}}}", t))

    def like(a, b):
        x, y = (pieces(t, max(size(a), size(b))) for t in (a, b))
        return len(x & y) / len(x | y) if x | y else 1.0

    got = {r.doc_id: r for r in fingerprints.edited_pairs(docs(spark, texts)).collect()}
    for i, t in enumerate(texts):
        after = texts[(i + 1) % len(texts)]
        half = len(t) // 2
        edited = t[: len(t) - half] + after[:half]
        assert got[i].near_edited == pytest.approx(like(t, edited)) and got[i].near_next == pytest.approx(like(t, after))


def test_likeness_follows_from_the_published_fingerprints(spark):
    rng = random.Random(9)
    line = lambda: " ".join(rng.choice(["ab", "cde", "fghij"]) for _ in range(12))
    texts = ["\n".join(line() for _ in range(9)) for _ in range(8)]
    df, third = docs(spark, texts), fingerprints.CELLS // 3
    got = {r.doc_id: r for r in fingerprints.edited_pairs(df).collect()}
    pairs = [(got[i].fingerprint, got[(i + 1) % 8].fingerprint, got[i].near_next) for i in range(8)]
    pairs += [(got[i].fingerprint, got[i].edited_fingerprint, got[i].near_edited) for i in range(8)]

    def cells(sketch):
        return {int(c, 16): [int(v, 16) for v in rest.split(".")] for c, rest in (x.split(":") for x in sketch.split("-") if x)}

    keys = {c[1] for a, b, _ in pairs for s in (a, b) for c in cells(s).values()}
    signed = spark.createDataFrame([(k - (k >> 63 << 64),) for k in keys], "k long")
    where = signed.select("k", fingerprints._check(F.col("k")).alias("h"), *[fingerprints._cell(F.col("k"), F.lit(s), F.lit(third), 0).alias(f"c{s}") for s in range(3)]).collect()
    at = {r.k % 2**64: (r.h, [r[f"c{s}"] + s * third for s in range(3)]) for r in where}
    peeled = 0
    for a, b, near in pairs:
        a, b, diff, only = cells(a), cells(b), {}, {1: 0, -1: 0}
        size = sum(c[0] for k, c in a.items() if k < third)
        for side, sign in ((a, 1), (b, -1)):
            for c, (n, k, h) in side.items():
                d = diff.setdefault(c, [0, 0, 0])
                diff[c] = [d[0] + sign * n, d[1] ^ k, d[2] ^ h]
        more = True
        while more:
            more = False
            for c, (n, k, h) in list(diff.items()):
                if abs(n) == 1 and k in at and at[k][0] == h and c in at[k][1]:
                    only[n], more = only[n] + 1, True
                    for o in at[k][1]:
                        d = diff[o]
                        diff[o] = [d[0] - n, d[1] ^ k, d[2] ^ h]
                    break
        if not any(any(d) for d in diff.values()) and (size - only[1]) / (size + only[-1]) == pytest.approx(near):
            peeled += 1
    assert peeled >= 10  # texts of one piece size; the others are cut anew


def test_next_texts_with_outlying_and_null_ids(spark):
    rng = random.Random(3)
    ids = [*range(-20, 400), 2**62, -(2**63), 2**63 - 1] + [None] * 60
    texts = [f"text {k}" for k in range(len(ids))]
    order = list(range(len(ids)))
    rng.shuffle(order)
    df = spark.createDataFrame([(ids[k], texts[k]) for k in order], "doc_id long, text string")
    hashes = {r.text: r.h for r in df.select("text", F.xxhash64("text").alias("h")).collect()}
    rows = sorted(zip(ids, texts), key=lambda r: (r[0] is not None, r[0] if r[0] is not None else hashes[r[1]]))
    want = {t: rows[(k + 1) % len(rows)][1] for k, (_, t) in enumerate(rows)}
    for per in (3, 1000):
        assert {r.text: r.next_text for r in fingerprints.with_next(df, per).collect()} == want


def test_near_duplicates_as_sql(spark):
    import duckdb

    from edgestream.llm import queries

    d = "/root/testdata/sf0.001"
    got = queries.op3_near_duplicates(spark, d).select("doc_id", "n_shingles", "component_id", "kept").collect()
    duckdb.execute(f"CREATE OR REPLACE VIEW documents AS SELECT * FROM '{d}/documents.parquet'")
    assert sorted(map(tuple, got)) == sorted(duckdb.execute(queries.oracle_sql()["op3_near_duplicates"]).fetchall())
