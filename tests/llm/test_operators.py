"""Each operator against a plain brute-force version, and on the awkward cases: nulls, empty and very long texts, ties, repeats."""

import collections
import hashlib
import math
import random
import re

import numpy as np
import pytest
from pyspark.sql import functions as F

from nestjoin.llm import decontamination, html_text, lm_score, mixing, quality_classifier, quality_rules, simhash, tokens, toxicity, url_filter
from nestjoin.llm.common import words_of
from nestjoin.llm.queries import URL_RULES, tokenizer_path

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, id string, fp int, size int, score int"
LONG = "the quick brown fox of the north and the long road to a town in it " * 4000
TEXTS = [None, "", " \n\t ", "One", "one  two\x0bthree", "a" * 50_000, LONG, "Ünïcode \u00a0 näh\u2003x <|endoftext|> y", "a b c d e f g h i j k l", "a b c d e f g h i j k l", "x\ny\nx\n\nx"]


@pytest.fixture(scope="module")
def awkward(spark):
    rows = [(i if i != 4 else None, t, ["en", "de", None, "xx"][i % 4], ["s1", None, "s1", "ä"][i % 4], 0, "clash", 1, 2, 3) for i, t in enumerate(TEXTS)]
    return spark.createDataFrame(rows + [rows[8]], SCHEMA)


@pytest.fixture(scope="module")
def docs(spark, small):
    return spark.read.parquet(f"{small}/documents.parquet")


def none(spark, schema=SCHEMA):
    return spark.createDataFrame([], schema)


def ascii_words(t):
    return re.findall(r"[^\x20\x09-\x0D]+", t or "")


def test_words_of_chunks(monkeypatch):
    from nestjoin.llm import common

    data = " ".join(["ab", "c" * 40, "ab", "d"] * 30).encode()
    whole = words_of(data, lm_score.SEPARATORS)
    monkeypatch.setattr(common, "CHUNK", 16)
    for x, y in zip(whole, words_of(data, lm_score.SEPARATORS), strict=True):
        assert (x == y).all()
    assert whole[2][0] == whole[2][2] != whole[2][1]


def test_token_counts(spark, docs, awkward):
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(tokenizer_path())
    for df in (docs, awkward):
        got = sorted(tuple(r) for r in tokens.token_counts(df, tokenizer_path()).select("n_bytes", "n_tokens", "over_limit").collect())
        want = []
        for r in df.collect():
            n = len(library.encode(r.text or "", add_special_tokens=False).ids)
            want.append((len((r.text or "").encode()), n, n > 1024))
        assert got == sorted(want)
    assert tokens.token_counts(none(spark), tokenizer_path()).count() == 0


def test_whole_tokens_are_proven():
    c = tokens.counter(tokenizer_path())
    assert c.proven > 30_000
    assert all(len(c.library.encode(w, add_special_tokens=False).ids) == 1 for w in list(c.whole)[:2000])


def base_numbers(t):
    w, t = ascii_words(t), t or ""
    lines = [x for x in t.split("\n") if ascii_words(x)]
    grams = collections.Counter(zip(w, w[1:], w[2:], strict=False))
    inside = {k for i in range(len(w) - 2) if grams[tuple(w[i : i + 3])] > 1 for k in (i, i + 1, i + 2)}
    failed = len(w) < 50 or 100 * len(inside) > 50 * len(w)
    return len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t)), len(lines) - len(set(lines)), len(inside), failed


def test_quality_rules(spark, docs, awkward):
    for df in (docs, awkward):
        got = quality_rules.quality_verdicts(df).collect()
        want = sorted(base_numbers(r.text) for r in df.collect())
        assert sorted(tuple(r)[1:7] for r in got) == want
        assert all(not (r.base_failed and r.kept) for r in got)
    labels = {r.doc_id: r.quality for r in spark.read.parquet("/root/testdata/sf0.01/labels.parquet").collect()}
    good = quality_rules.quality_verdicts(spark.read.parquet("/root/testdata/sf0.01/documents.parquet")).where("not base_failed").collect()
    known = [(labels[r.doc_id], r.kept) for r in good if r.doc_id in labels]
    assert np.mean([k for q, k in known if q == 1]) > 0.97 and np.mean([k for q, k in known if q == 0]) < 0.05
    assert quality_rules.quality_verdicts(none(spark)).count() == 0
    kept = quality_rules.keep_good(docs)
    assert kept.columns == docs.columns
    assert {r.doc_id for r in kept.collect()} == {r.doc_id for r in quality_rules.quality_verdicts(docs).where("kept").collect()}


def plain_verdicts(rows):
    """The rules once more, in plain Python: (doc_id, kept)."""
    names, out, groups = {**quality_rules.COMMON_WORDS, "other": [w for own in quality_rules.COMMON_WORDS.values() for w in own[:3]]}, [], collections.defaultdict(list)
    classes = [str.isupper, lambda c: c in "0123456789", lambda c: c in " \t\n\x0b\x0c\r", lambda c: c in ".,;:'\"()-", lambda c: c in "!?#*$%&|<>@~^_=+/\\{}[]"]

    def rest(counts, total):
        return [c / max(total, 1) for c in counts] + [(total - sum(counts)) / max(total, 1)]

    def distance(p, q):
        if q is None:
            return 0.0
        part = lambda a, b: a * math.log2(2 * a / (a + b)) if a > 0 else 0.0
        return math.sqrt(max(0.0, sum(part(a, b) + part(b, a) for a, b in zip(p, q, strict=True))) / 2)

    for r in rows:
        t, w = r.text or "", ascii_words(r.text)
        low, lang = collections.Counter(x.lower() for x in w), r.lang if r.lang in quality_rules.COMMON_WORDS else "other"
        p, c = rest([sum(map(f, t)) for f in classes], len(t)), rest([low[k] for k in names[lang]], len(w))
        out.append((r.doc_id, lang, len(w), base_numbers(r.text)[-1], p, c))
        if len(w) >= 50:
            groups[lang].append((p, c))
    mean = lambda x: tuple([sum(v[i][k] for v in x) / len(x) for k in range(len(x[0][i]))] for i in (0, 1))
    ref = {}
    for lang in names:
        own = groups[lang]
        near = [v for v in own if distance(v[0], mean(own)[0]) <= 0.25 and distance(v[1], mean(own)[1]) <= 0.25]
        ref[lang] = mean(near) if len(near) >= 20 else (quality_rules.USUAL_CLASSES, None if lang == "other" else quality_rules.USUAL_WORDS)
    return sorted((i, not failed and distance(p, ref[g][0]) <= 0.16 and distance(c, ref[g][1]) <= 0.15 + 1 / math.sqrt(max(n, 1))) for i, g, n, failed, p, c in out)


def test_quality_verdicts_by_plain_python(spark, docs):
    good = "El río nace en la sierra y baja despacio por el valle que los pastores llaman viejo. En las tardes de verano se oye el agua entre las piedras, y la gente del pueblo sale a pasear por un camino que lleva al molino. Dicen que la casa del molinero se cerró hace muchos años, pero en invierno todavía se ve luz en una ventana. Los niños no quieren pasar de noche cerca del puente, y los mayores prefieren no hablar de ello."
    few = [(9001, " ".join(str(i) for i in range(80)), "es"), (9002, good, "es"), (9003, " ".join(f"#{i}&" for i in range(80)), "es")]
    few = spark.createDataFrame(few, "doc_id long, text string, lang string")
    for df in (docs, few):
        assert sorted((r.doc_id, r.kept) for r in quality_rules.quality_verdicts(df).collect()) == plain_verdicts(df.collect())
    assert [k for _, k in plain_verdicts(few.collect())] == [False, True, False]  # a language of few documents has a verdict too


def test_js_distance(spark):
    row = spark.range(1).select(quality_rules.js_distance(F.array(F.lit(1.0), F.lit(0.0)), F.array(F.lit(0.0), F.lit(1.0))).alias("far"), quality_rules.js_distance(F.array(F.lit(0.5), F.lit(0.5)), F.array(F.lit(0.5), F.lit(0.5))).alias("same")).first()
    assert (row.far, row.same) == (1.0, 0.0)


def plain_targets(sizes, weights, cap=3):
    total, left, target = sum(sizes.values()), dict(zip(sizes, weights, strict=True)), {}
    while left:
        rest, w = total - sum(target.values()), sum(left.values())
        full = [s for s in left if rest * left[s] / w > cap * sizes[s]]
        if not full:
            return target | {s: rest * left[s] / w for s in left}
        for s in full:
            target[s] = cap * sizes[s]
            del left[s]
    return target


def test_mixing(spark, docs, awkward):
    for df in (docs, awkward):
        got = mixing.mix(df, keep=["source"]).collect()
        assert sorted(r["size"] for r in got) == sorted(len(ascii_words(r.text)) for r in df.collect())
        sizes = collections.defaultdict(int)
        for r in got:
            sizes[r.source] += r["size"]
        order = sorted(sizes, key=lambda s: (s is None, s or ""))
        target = plain_targets({s: sizes[s] for s in order}, [(5, 2, 1)[i % 3] for i in range(len(order))])
        taken = collections.defaultdict(int)
        for r in got:
            assert math.isclose(r.target, target[r.source], rel_tol=1e-9, abs_tol=1e-6) and r.source_size == sizes[r.source] and r.taken <= 3 * r["size"]
            taken[r.source] += r.taken
        assert all(abs(taken[s] - target[s]) <= max(20, 0.01 * target[s]) for s in sizes)
        assert sorted(map(tuple, mixing.mix(df, keep=["source"]).collect()), key=str) == sorted(map(tuple, got), key=str)
    assert mixing.mix(none(spark)).count() == 0


def test_mixing_reaches_small_targets(spark):
    def rows(source, docs, words):
        return [(f"{source}{i}", source, "w " * words) for i in range(docs)]

    # `a` is huge, `b` and `c` one document each of less than two slots' words, `e` a single word
    data = rows("a", 400, 5000) + rows("b", 1, 7) + rows("c", 1, 23) + rows("d", 90, 10) + rows("e", 1, 1)
    df = spark.createDataFrame(data, "doc_id string, source string, text string")
    taken, target = collections.defaultdict(int), {}
    for r in mixing.mix(df, weights=(5, 2, 1, 1, 1), keep=["source"]).collect():
        taken[r.source] += r.taken
        target[r.source] = r.target
        assert r.taken <= 3 * r["size"]
    assert {s: abs(taken[s] - t) <= 0.5 for s, t in target.items()} == dict.fromkeys("abcde", True)
    assert [taken[s] for s in "bcde"] == [21, 69, 2700, 3]


def test_keep_taken_keeps_each_row_once(spark):
    rows = [(1, "a b c", "s", 0)] * 3 + [(2, "d e f g", "s", 1)] * 2 + [(None, "h i", None, 2), (4, None, "s", 3), (5, "j k l", "t", 4)]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string, size int")
    got = mixing.keep_taken(df)
    assert got.columns == ["doc_id", "text", "source", "size", "source_size", "target", "taken"]
    found = collections.Counter(r.doc_id for r in got.collect())
    assert found == {1: 3, 2: 2, None: 1, 5: 1} and mixing.keep_taken(df.limit(0)).count() == 0


def test_schedule_is_low_discrepancy(spark):
    shares = spark.createDataFrame([(1, 0.0, 0.7), (2, 0.7, 0.9), (3, 0.9, 1.0)], "place int, low double, high double")
    rows = mixing.schedule(shares, F.lit(1000), 1000).collect()
    n = collections.Counter(r.place for r in rows)
    assert abs(n[1] - 700) <= 3 and abs(n[2] - 200) <= 3 and abs(n[3] - 100) <= 3
    for p in (1, 2, 3):
        own = sorted((r.slot, r["rank"]) for r in rows if r.place == p)
        assert [k for _, k in own] == list(range(len(own)))


def plain_rule(url):
    at = (url or "").find("://")
    rest = url[at + 3 :] if url and at >= 0 else ""
    host, path = re.match(r"([^/?#]*)([^?#]*)", rest).groups()
    host = re.sub("[A-Z]", lambda m: m[0].lower(), host)
    fits = [(len(r), r, v) for v, r in URL_RULES for h, p in [(r.split("/")[0], "/" + r.split("/", 1)[1])] if (host == h or host.endswith("." + h)) and path.startswith(p)]
    return host, path, *(max(fits)[1:] if fits else (None, None))


def test_url_filter(spark, small):
    urls = [None, "", "no scheme", "HTTP://Www.Example.COM/en/a?b#c", "http://x.com", "http://x.com/", "http://com/", "http://notcom/", "https://a.net/es/1", "https://é.net/fr/", "x://y://z.com/en/"]
    extra = spark.createDataFrame([(1000 + i, u, "") for i, u in enumerate(urls)] + [(None, "http://a.org/en/1", None)] * 2, "page_id long, url string, html string")
    pages = spark.read.parquet(f"{small}/pages.parquet").unionByName(extra)
    got = url_filter.url_verdicts(pages, URL_RULES).collect()
    want = {(r.page_id, r.url): plain_rule(r.url) for r in pages.collect()}
    assert len(got) == pages.count()
    for r in got:
        options = {w for (i, _), w in want.items() if i == r.page_id}
        assert any((r.host, r.path, r.rule) == w[:3] and (w[3] is None or r.verdict == w[3]) for w in options) and r.verdict in ("allow", "block")
    assert url_filter.url_verdicts(pages.limit(0), URL_RULES).count() == 0


def test_url_models_count_every_decided_url(spark):
    """More URLs a verdict than any sample took; scores are those of plain models over all of them, copies and reruns change nothing."""
    urls = [f"http://{'abc'[i % 3]}{i * 7919 % 10007}.{kind}/{i}" for i in range(12_000) for kind in ("com", "net/fr")]
    other = ["http://a1.org/1", "http://c5.com.org/x?y#é", "", None, "none/of/it", "http://c5.com.org/x?y#é"]
    pages = spark.createDataFrame([(i, u) for i, u in enumerate(urls + other)] + [(None, "http://x.org")] * 3, "page_id long, url string")
    got = url_filter.url_verdicts(pages, URL_RULES).collect()
    assert len(got) == len(urls) + len(other) + 3 and all((r.score is None) == (r.rule is not None) for r in got)
    assert sorted(map(str, got)) == sorted(map(str, url_filter.url_verdicts(pages, URL_RULES).collect()))
    text = lambda u: (u or "").partition("://")[2] or u or ""
    hashes = {r.t: r.h for r in spark.createDataFrame([(text(u),) for u in urls], "t string").select("t", F.xxhash64("t").alias("h")).collect()}
    models, tune = [], {}
    for kind, top in (("block", ".net/"), ("allow", ".com/")):
        of = {t: h for t, h in hashes.items() if top in t}
        tune[kind] = [t for t, h in of.items() if (h % 5 == 0 or h == min(of.values())) and h != max(of.values())]
        models.append(url_filter.Markov(sorted(of.keys() - set(tune[kind]))))
    score = lambda t: sum(math.log(models[0].probability(g[:-1], g[-1]) / models[1].probability(g[:-1], g[-1])) for g in url_filter.sequences(t)) / (len(t) + 1)
    found = {r.page_id: r for r in got if r.rule is None}
    cuts = {r.verdict for r in got if r.rule is None}
    for i, u in enumerate(other, len(urls)):
        assert math.isclose(found[i].score, score(text(u)), abs_tol=1e-8), u
    low = max(map(score, tune["allow"]))
    assert low < min(map(score, tune["block"])) and all(r.verdict == "allow" for r in found.values() if r.score <= low) and cuts <= {"allow", "block"}


def test_url_threshold_is_the_best_of_all_scores(spark):
    rng = random.Random(5)
    rows = [(k, rng.choice([rng.gauss(m, 0.4), round(rng.gauss(m, 0.4), 1)])) for k, m in (("allow", -0.2), ("block", 0.3)) for _ in range(300 if m < 0 else 170)]
    marks, best = sorted({s for _, s in rows}), (0, 0)
    for s, to in zip(marks, [*marks[1:], marks[-1] + 1], strict=True):
        best = max(best, (sum(k == "allow" and x <= s for k, x in rows) * 170 + sum(k == "block" and x > s for k, x in rows) * 300, (s + to) / 2))
    assert url_filter.threshold(spark.createDataFrame(rows, "verdict string, score double")) == best[1]


def test_markov_is_a_distribution():
    m = url_filter.Markov(["abcab", "abd"], order=3)
    for context in ("", "a", "ab", "zz", "\x02\x02\x02"):
        assert math.isclose(sum(m.probability(context, chr(c)) for c in range(256)), 1.0, rel_tol=1e-9)


def article(html):
    import html as lib

    html = re.sub(r"(?s)<script.*?</script>|<style.*?</style>|<!--.*?-->", "", html)
    found = re.search(r"(?s)<article>(.*?)(</article>|$)", html)
    parts = re.split(r"</?(?:p|h1)>", re.sub(r"</?b>", "", found[1]).replace("<br>", " ")) if found else []
    return "\n\n".join(x for x in (" ".join(lib.unescape(re.sub(r"<[^<>]*$", "", p)).split()) for p in parts) if x)


def test_html_text(spark):
    pages = spark.read.parquet("/root/testdata/sf0.01/pages.parquet")
    model = html_text.train()
    got = {r.page_id: r for r in html_text.main_text(pages, model).collect()}
    assert all(got[r.page_id].text == article(r.html) and got[r.page_id].n_chars == len(got[r.page_id].text) for r in pages.collect())
    odd = spark.createDataFrame([(1, None, None), (2, "u", ""), (3, "u", "<<<>>><p"), (4, "u", "<div>" * 5000 + "x"), (None, "u", "<a href='x>")], "page_id long, url string, html string")
    assert html_text.main_text(odd, model).count() == 5
    assert {r.page_id: r.text for r in html_text.main_text(odd, model).collect()}[1] == ""


def test_html_text_drops_no_more_than_it_should(spark):
    model, paragraph = html_text.train(), "<p>An ordinary sentence of the article, with commas and a full stop. " + "Another one follows it, as long. " * 4
    text = " ".join(paragraph[3:].split())
    inner = {
        "svg": ("<svg width='1'/>", None), "open svg": ("<svg>", None), "iframe": ("<iframe src='x'/>", None), "open noscript": ("<noscript>", None), "template": ("<template><p>no</p></template>", None),
        "math": ("<p>before <math><mi>x</mi><mo>=</mo><mn>1</mn></math> after</p>", "before x=1 after"), "closed math": ("<p>before <math/> after</p>", "before after"), "svg in a sentence": ("<p>one <svg><text>no</text></svg> two</p>", "one two"),
    }
    rows = [(k, f"<html><body><article><h1>A title of it</h1>{paragraph}</p>{x}{paragraph}</p></article></body></html>") for k, (x, _) in inner.items()]
    depths = {f"deep {n}": n for n in (2, 60, 120, 500, 4000)}
    rows += [(k, f"<html><body><article><h1>A title of it</h1>{'<div>' * n}{paragraph}</p>{'</div>' * n}{paragraph}</p></article></body></html>") for k, n in depths.items()]
    rows += [("plain", f"<html><body><div><div><h1>A title of it</h1>{paragraph}</p>{paragraph}</p></div></div></body></html>")]
    rows += rows[:1]  # a repeated row, an extra column whose name clashes, and a very long page
    rows += [("long", f"<html><body><article>{(paragraph + '</p>') * 3000}</article></body></html>")]
    df = spark.createDataFrame([(k, "u", h, "clash", 1) for k, h in rows], "page_id string, url string, html string, text string, n_chars int")
    got = html_text.main_text(df, model).collect()
    assert len(got) == len(rows)
    for r in got:
        want = ["A title of it", text, *([inner[r.page_id][1]] if inner.get(r.page_id, ("", None))[1] else []), text] if r.page_id != "long" else [text] * 3000
        assert r.text.split("\n\n") == want, r.page_id
    assert html_text.main_text(df.limit(0), model).count() == 0


def test_html_decisions_never_contradict():
    import random

    model, rng = html_text.train(pages=120, trees=15), random.Random(3)
    for _ in range(30):
        page = html_text.Page(html_text.sample_page(rng)[0])
        keep = page.decode(model.log_odds(page.features()))
        assert all(keep[page.parent[v]] for v in range(1, len(keep)) if keep[v])


def test_lm_score(spark, docs, awkward):
    for df in (docs, awkward):
        rows = df.collect()
        of = [(r.doc_id, (r.text or "").encode().lower().split()) for r in rows]
        counts = collections.Counter(g for _, w in of for k in (1, 2, 3) for g in zip(*[w[j:] for j in range(k)], strict=False))
        counts = {g: n for g, n in counts.items() if n >= 2}
        total, want = sum(len(w) for _, w in of), []
        for _, w in of:
            s = 0.0
            for i in range(len(w)):
                most = min(3, i + 1)
                for k in range(most, 0, -1):
                    g = tuple(w[i - k + 1 : i + 1])
                    if k == 1 or g in counts:
                        s += math.log10(counts.get(g, 1) / total if k == 1 else counts[g] / counts[g[:-1]]) + (most - k) * math.log10(0.4)
                        break
            want.append(round(s, 4))
        got = lm_score.backoff_scores(df).collect()
        assert np.allclose(sorted(r.log10_sum for r in got), sorted(want), atol=1e-3)
    assert lm_score.backoff_scores(none(spark)).count() == 0


def test_lm_score_query_counts_every_ngram(spark, docs, small):
    from nestjoin.llm.queries import op6_lm_score

    of = [(r.doc_id, (r.text or "").encode().lower().split()) for r in docs.collect()]
    counts = collections.Counter(g for _, w in of for k in (1, 2, 3) for g in zip(*[w[j:] for j in range(k)], strict=False))
    total, want = sum(len(w) for _, w in of), []
    for i, w in of:  # every n-gram of a text is in the corpus, so no word backs off
        s = sum(math.log10(counts[g] / counts[g[:-1]] if len(g) > 1 else counts[g] / total) for g in (tuple(w[max(0, k - 2) : k + 1]) for k in range(len(w))))
        want.append((i, len(w), max(0, len(w) - 2), min(1, len(w)), s))
    got = sorted((r.doc_id, r.n_words, r.n_full, r.n_single, r.log10_sum) for r in op6_lm_score(spark, small).collect())
    assert [x[:4] for x in got] == sorted(x[:4] for x in want)
    assert np.allclose([x[4] for x in got], [x[4] for x in sorted(want)], atol=1e-6)


def test_toxicity_compares_lengths_of_two_trained_dictionaries():
    import zstandard

    rng = np.random.default_rng(2)
    word = lambda: "".join(rng.choice(["an", "re", "ti", "on", "the", "mo"]) for _ in range(3))
    plain = [" ".join(word() for _ in range(200)) for _ in range(300)]
    rows = [(t, 0) for t in plain[:200]] + [(t + " vile rotten vile", 1) for t in plain[200:]]
    rng.shuffle(rows)
    rows = [(str(t), int(y)) for t, y in rows]
    model = toxicity.train(rows)
    learn = rows[::2]
    ordinary, toxic, tail = toxicity.dictionaries([t for t, y in learn if y], [t for t, y in learn if not y])
    assert model.histories == (ordinary + tail, toxic + ordinary + tail) and b"rotten" in toxic and b"rotten" not in ordinary
    how = zstandard.ZstdCompressionParameters.from_level(12, min_match=4, write_checksum=0, write_content_size=0, write_dict_id=0)
    for w in (b" vile ", b" rotten ", b" antire "):
        sizes = [len(zstandard.ZstdCompressor(dict_data=zstandard.ZstdCompressionDict(h, dict_type=zstandard.DICT_TYPE_RAWCONTENT), compression_params=how).compress(w + tail)) for h in model.histories]
        assert model.difference(w) == sizes[0] - sizes[1]
    assert model.difference(b" rotten ") > max(0, model.difference(b" antire "))
    assert model.score("vile rotten vile " + plain[0]) > 0.7 > model.score(plain[1])


def test_classifiers_held_out(spark):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.1/{t}.parquet") for t in ("documents", "labels"))
    for got, label, floor in ((quality_classifier.quality_scores(docs, labels), "quality", 0.97), (toxicity.toxicity_scores(docs, labels), "toxic", 0.95)):
        rows = got.join(labels, "doc_id").where("held_out").collect()
        assert np.mean([r.predicted == r[label] for r in rows]) > floor
        assert all(0 <= r.score <= 1 for r in rows)


def test_classifiers_on_awkward_rows(spark, awkward, docs, small):
    labels = spark.read.parquet(f"{small}/labels.parquet")
    odd = labels.select("doc_id", F.lit(None).cast("int").alias("quality"), F.lit(1).alias("toxic"))
    for learn in (labels, odd, odd.limit(0)):
        for f in (quality_classifier.quality_scores, toxicity.toxicity_scores):
            model = (quality_classifier.fit if f is quality_classifier.quality_scores else toxicity.fit)(docs, learn)
            got = f(awkward, learn, model=model).collect()
            assert len(got) == awkward.count() and all(0 <= r.score <= 1 and r.predicted in (0, 1) and r.held_out is not None for r in got)


def words8(t):
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))


def plain_hits(docs, items, width=10):
    windows = collections.defaultdict(set)
    for i, t in items:
        w = words8(t)
        for k in range(max(1, len(w) - width + 1) if w else 0):
            windows[tuple(w[k : k + width])].add(str(i))
    sizes, out = {len(w) for w in windows}, []
    for i, t in docs:
        w, hit, names = words8(t), set(), set()
        for n in sizes:
            for k in range(len(w) - n + 1):
                if tuple(w[k : k + n]) in windows:
                    hit.update(range(k, k + n))
                    names |= windows[tuple(w[k : k + n])]
        out.append((i, len(w), len(hit), len(names), hashlib.sha256(",".join(sorted(names)).encode()).hexdigest(), bool(hit)))
    return sorted(out, key=str)


def test_decontamination(spark, docs, awkward, small, monkeypatch):
    bench = spark.read.parquet(f"{small}/benchmark.parquet").select("item_id", "text").unionByName(spark.createDataFrame([(901, "C d E"), (902, None), (903, "road to"), (904, "c d e")], "item_id long, text string"))
    items = [(r.item_id, r.text) for r in bench.collect()]
    for df in (docs, awkward):
        want = plain_hits([(r.doc_id, r.text) for r in df.collect()], items)
        assert sorted(map(tuple, decontamination.decontaminate(df, bench).collect()), key=str) == want
        clean = decontamination.keep_clean(df, bench)
        assert clean.columns == df.columns and clean.count() == sum(not x[-1] for x in want)
    monkeypatch.setattr(decontamination, "BLOCK_BYTES", 700)  # several blocks give the same
    monkeypatch.setattr(decontamination, "SHARD_BYTES", 3000)  # as do many shards, and texts indexed in pieces
    assert sorted(map(tuple, decontamination.decontaminate(docs, bench).collect()), key=str) == plain_hits([(r.doc_id, r.text) for r in docs.collect()], items)
    assert decontamination.decontaminate(none(spark), bench).count() == 0
    assert decontamination.decontaminate(docs, bench.limit(0)).where("contaminated").count() == 0
    near = decontamination.proximity_matches(spark.createDataFrame([(1, "b x x a"), (2, "a " + "x " * 30 + "b")], "doc_id long, text string"), spark.createDataFrame([(5, "a b")], "item_id long, text string"), span=5)
    assert {(r.doc_id, r.item) for r in near.collect()} == {(1, "5")}


def test_index_is_stored_and_answers_both_kinds_of_query(spark):
    rows = spark.createDataFrame([(1, "b x x a b c"), (2, None), (3, "a b " * 3), (4, "")], "doc_id long, text string")
    index = decontamination.Index(rows, "doc_id", "text")
    assert index.docs.count() == 4
    terms = {}
    for r in index.rows.collect():
        h = np.cumsum(decontamination.unpack(r.terms, np.uint64), dtype=np.uint64)
        n = decontamination.unpack(r.counts, np.uint32)
        p = np.cumsum(decontamination.unpack(r.positions, np.uint32), dtype=np.uint32)
        assert {int(x) // (2**64 // decontamination.BUCKETS) for x in h} == {r.bucket}
        for x, own in zip(h.tolist(), np.split(p, np.cumsum(n)[:-1]), strict=True):
            terms.setdefault(x, []).extend(own.tolist())
    assert sorted(len(x) for x in terms.values()) == [1, 2, 4, 5]  # c, x, a, b
    items = spark.createDataFrame([(5, "a b")], "item_id long, text string")
    first, second = (sorted((r.shard, r.no, len(r.spans)) for r in decontamination.phrase_hits(index, items).collect()) for _ in range(2))
    assert first == second and sum(k for _, _, k in first) >= 2  # the stored lists are used again
    index.drop()


def test_index_pieces():
    for data in (b"ab cd " * 2_000_000, b"x" * 9_000_000, b"", b"one two"):
        assert b"".join(decontamination.pieces(data)) == data


def plain_components(df, width=3, radius=2):
    fps = {}
    for r in df.collect():
        fps.setdefault(simhash.fingerprint(r.text or "", width) & (2**64 - 1), []).append(r.doc_id)
    keys = [k for k, ids in fps.items() if any(i is not None for i in ids)]
    root = {k: k for k in fps}

    def find(k):
        while root[k] != k:
            k = root[k]
        return k

    for a, x in enumerate(keys):
        for y in keys[a + 1 :]:
            if (x ^ y).bit_count() <= radius:
                root[find(x)] = find(y)
    low = {}
    for k, ids in fps.items():
        low[find(k)] = min([low.get(find(k), math.inf), *(i for i in ids if i is not None)])
    return sorted(((i, f"{k:016x}", None if low[find(k)] == math.inf else low[find(k)]) for k, ids in fps.items() for i in ids), key=str)


def test_fingerprint_by_definition():
    import xxhash

    w = "The cat sat on the mat".lower().split()
    h = [xxhash.xxh64_intdigest(" ".join(w[i : i + 3]).encode(), 42) for i in range(4)]
    want = sum(1 << b for b in range(64) if sum(x >> b & 1 for x in h) * 2 > 4)
    assert simhash.fingerprint("The cat  sat on\nthe MAT") & (2**64 - 1) == want and simhash.fingerprint(" ") == 0


def test_simhash(spark, docs, awkward, monkeypatch):
    for df in (docs, awkward):
        assert sorted(map(tuple, simhash.near_duplicates(df).collect()), key=str) == plain_components(df)
    assert simhash.near_duplicates(none(spark)).count() == 0
    wide = spark.createDataFrame([(i, f"w{i} " * (i % 7 + 1)) for i in range(400)], "doc_id long, text string")
    want = plain_components(wide, radius=9)
    monkeypatch.setattr(simhash, "HOT", 8)  # hot keys are dealt on and give the same
    assert sorted(map(tuple, simhash.near_duplicates(wide, radius=9).collect()), key=str) == want


def test_bit_sliced_distances():
    rng = np.random.default_rng(1)
    x = rng.integers(0, 2**63, 300, dtype=np.uint64)
    x[1::2] = x[::2] ^ (np.uint64(1) << rng.integers(0, 63, 150).astype(np.uint64))
    for radius in (0, 1, 2, 5, 14):
        assert (simhash.within(x, x[:70], radius) == (np.bitwise_count(x[:, None] ^ x[None, :70]) <= radius)).all()


def test_components_of_chains(spark):
    edges = spark.createDataFrame([(i + 1, i) for i in range(0, 40)] + [(100 + i, 99) for i in range(30)] + [(7, 3)], "u long, v long")
    got = {r.node: r.root for r in simhash.components(edges).collect()}
    assert all(got[i] == 0 for i in range(1, 41)) and all(got[100 + i] == 99 for i in range(30))


def test_keep_one(spark, docs, awkward, monkeypatch):
    base = " ".join(f"word{i}" for i in range(200))
    near = base.replace("word50 ", "other ")  # 5 of 196 shingles differ
    far = " ".join(f"else{i}" for i in range(200))
    rows = [(1, base), (2, near), (3, far), (4, base), (5, None), (6, ""), (3, far)]
    df = spark.createDataFrame([(i, t, "en", "s", 0) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    assert sorted(r.doc_id for r in simhash.keep_one(df).collect()) == [1, 3, 5]
    assert simhash.keep_one(awkward).columns == awkward.columns
    want = {r.doc_id for r in simhash.keep_one(docs).collect()}
    monkeypatch.setattr(simhash, "HOT", 4)
    assert {r.doc_id for r in simhash.keep_one(docs).collect()} == want


def plain_kept(texts, width=5, least=0.8):
    sets = [{tuple(w[i : i + width]) for i in range(len(w) - width + 1)} for w in (t.split() for t in texts)]
    root = list(range(len(texts)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i, x in enumerate(sets):
        for j in range(i):
            if len(x & sets[j]) / len(x | sets[j]) >= least:
                a, b = find(i), find(j)
                root[max(a, b)] = min(a, b)
    return {i for i in root if find(i) == i}


def test_keep_one_decides_by_exact_similarity(spark, monkeypatch):
    rng = np.random.default_rng(7)
    texts = []
    for b in range(150):  # pairs of similarity 0.75 to 0.9
        base = [f"b{b}w{i}" for i in range(204)]
        other, n = list(base), int(rng.integers(2, 7))
        for i in range(n):
            other[10 + 190 * i // n] = f"b{b}x{i}"
        texts += [" ".join(base), " ".join(other)]
    texts.append(" ".join([*texts[0].split(), *texts[0].split()[:100] * 6]))  # the same shingles but four, repeated
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    want = plain_kept(texts)
    assert 160 < len(want) < 290
    assert {r.doc_id for r in simhash.keep_one(df).collect()} == want
    monkeypatch.setattr(simhash, "SET_BYTES", 1000)  # chunks of a component give the same
    assert {r.doc_id for r in simhash.keep_one(df).collect()} == want


def test_quality_classifier_solves_its_normal_equations(spark, docs, small):
    labels = spark.read.parquet(f"{small}/labels.parquet")
    model = quality_classifier.fit(docs, labels, features=40)
    known = collections.defaultdict(int)
    for r in labels.where("crc32(cast(doc_id as string)) % 5 <> 0").collect():
        known[r.doc_id] = max(known[r.doc_id], r.quality)
    rows = [(quality_classifier.statistics(r.text or ""), known[r.doc_id]) for r in docs.collect() if r.doc_id in known]
    z, y = model.lift(np.array([x for x, _ in rows])), np.array([k for _, k in rows], float)
    a, b = quality_classifier.normal_equations(spark.createDataFrame([(list(map(float, x)), k) for x, k in rows], "x array<double>, y int").repartition(3), model)
    assert np.allclose(a, z.T @ z) and np.allclose(b, z.T @ y)
    assert np.isclose(model.score(np.array([quality_classifier.statistics("")]))[0], model.calibrate(model.lift(np.array([quality_classifier.statistics("")])) @ model.beta)[0])


def test_pipeline_stages_on_awkward_rows(spark, awkward, small):
    import corpus_pipeline

    for _, stage in corpus_pipeline.STAGES:
        for df in (awkward, awkward.limit(0)):
            got = stage(spark, df, small)
            assert set(df.columns) <= set(got.columns)
            assert got.count() <= df.count()


def test_pipeline(spark, small):
    import corpus_pipeline

    docs, columns = spark.read.parquet(f"{small}/documents.parquet"), None
    counts = [docs.count()]
    for _, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, small).checkpoint()
        columns = docs.columns
        counts.append(docs.count())
    assert counts == sorted(counts, reverse=True) and counts[-1] > 0
    assert {"doc_id", "text", "taken"} <= set(columns)
    assert corpus_pipeline.run(spark, small).count() == counts[-1]
