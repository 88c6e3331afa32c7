import random
import re
import time

from pyspark.sql import functions as F

from evenload.llm import common, toxicity


def distance(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        row = _next(row, i, x, b)
    return row[-1]


def _next(row, i, x, b):
    out = [i]
    for j, y in enumerate(b, 1):
        out.append(min(row[j] + 1, out[-1] + 1, row[j - 1] + (x != y)))
    return out


def test_automaton_equals_dynamic_programming():
    rng = random.Random(0)
    terms = {"".join(rng.choices("abc", k=rng.randint(1, 7))) for _ in range(60)}
    trie = toxicity.Trie(terms)
    for _ in range(300):
        word = "".join(rng.choices("abc", k=rng.randint(0, 8)))
        for edits in (0, 1, 2):
            got = dict(trie.search(word, edits))
            assert got == {t: distance(word, t) for t in terms if distance(word, t) <= edits}


def test_prefilter_loses_no_term():
    rng = random.Random(1)
    terms = {"".join(rng.choices("abcd", k=rng.randint(5, 9))): 1.0 for _ in range(40)}
    match = toxicity.Matcher(toxicity.Model(terms=terms))
    for _ in range(3000):
        word = "".join(rng.choices("abcd", k=rng.randint(3, 10)))
        near = any(distance(word, t) <= 1 for t in terms)
        assert bool(match.near(word)) == near


def test_quotation_differs_from_abuse():
    match = toxicity.Matcher(toxicity.Model(terms={"idiot": 3.0}))
    plain = toxicity.features(b"you are an idiot", match)
    quoted = toxicity.features(b'the word "idiot" is old', match)
    told = toxicity.features(b"they said idiot once", match)
    assert plain[0] > 0 and not quoted[0] and not told[0] and quoted[3] > 0 and told[3] > 0
    assert toxicity.features(b"an idi0t and an idot", match)[1] > 0


def test_held_out_accuracy(spark, sf01):
    docs = spark.read.parquet(f"{sf01.replace('sf0.01', 'sf0.1')}/documents.parquet")
    labels = spark.read.parquet(f"{sf01.replace('sf0.01', 'sf0.1')}/labels.parquet")
    held = F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(4)) == 2
    model = toxicity.fit(docs, labels.where(~held))
    rows = toxicity.score(docs, model).join(labels, "doc_id").where(held).select("toxicity", "toxic").collect()
    hits = sum(r.toxic and r.toxicity >= 0.3 for r in rows)
    wrong = sum(not r.toxic and r.toxicity >= 0.3 for r in rows)
    assert hits / sum(r.toxic for r in rows) > 0.9
    assert hits / (hits + wrong) > 0.85  # at 0.3, a document as likely toxic as not is predicted to be
    unsure = [r for r in rows if 0.3 <= r.toxicity < 0.9]
    if len(unsure) > 10:
        assert abs(sum(r.toxicity for r in unsure) / len(unsure) - sum(r.toxic for r in unsure) / len(unsure)) < 0.25


def test_every_learnt_word_is_found_misspelled(spark):
    """fit() and score() on a table too small for a term to reach a likelihood ratio of 100."""
    rng = random.Random(2)
    filler = ["".join(rng.choices("abcdefghijklmnopqrstuvwxyz", k=rng.randint(3, 9))) for _ in range(400)]
    bad = ["zogwort", "murkel", "snarfle", "quibbo"]

    def text(*extra):
        words = rng.sample(filler, 20)
        words[7:7] = extra
        return " ".join(words)

    spoilt = lambda w, k: w[: k % len(w)] + "y" + w[k % len(w) + 1 :]
    docs = [(n, text(*rng.sample(bad, 2), *([spoilt(bad[n % 4], n)] if n % 2 else [])), 1) for n in range(24)]
    docs += [(n, text(), 0) for n in range(24, 200)]
    planted = ["zogwrot", "zogwor", "zogworrt", "murkyl", "mukrel", "snarflee", "snrafle", "xquibbo", "quibob"]
    docs += [(1000 + n, text(w), None) for n, w in enumerate(planted)] + [(2000 + n, text(), None) for n in range(20)]
    df = spark.createDataFrame(docs, "doc_id long, text string, toxic int")
    model = toxicity.fit(df.select("doc_id", "text"), df.select("doc_id", "toxic"))
    assert set(bad) <= set(model.terms) | set(model.folded)
    got = {r.doc_id: r.toxicity for r in toxicity.score(df, model).collect()}
    assert all(got[1000 + n] >= toxicity.THRESHOLD for n in range(len(planted)))
    assert all(got[2000 + n] < toxicity.THRESHOLD for n in range(20))


def test_words_that_a_stem_stands_for_are_found_misspelled():
    match = toxicity.Matcher(toxicity.Model(stems={"idio": 3.0}, folded={"idiots": 2.5, "idiotic": 2.0}))
    assert match[b"idiots"] == (2, 3.0) and match[b"iddiots"] == (1, 2.5) and match[b"diiotic"] == (1, 2.0) and match[b"iritic"] is None


def plain_quoted(text, places):
    """Each hit against its whole line, one at a time."""
    out, number = {}, 0
    for line in text.lower().split("\n"):
        at = [(m.start(), m.end(), m.group()) for m in re.finditer("[a-z0-9]+", line)]
        for n, (start, end, _) in enumerate(at, number):
            inside = line[:start].count('"') % 2 == 1 and '"' in line[end:]
            out[n] = inside or any(w in toxicity.REPORTING and abs(k - n) <= toxicity.WINDOW for k, (_, _, w) in enumerate(at, number))
        number += len(at)
    return [out[p] for p in places]


def test_quotation_against_each_line_searched_plainly(monkeypatch):
    rng = random.Random(5)
    for size in (1 << 20, 64):  # the second cuts lines into slices
        monkeypatch.setattr(common, "SLICE", size)
        for _ in range(200):
            text = "".join(rng.choices(["idiot", "you", "said", "x", ' "', '" ', "\n", " ", ", ", " "], [2, 4, 1, 6, 1, 1, 1, 8, 1, 8], k=rng.randint(1, 150)))
            words = re.findall("[a-z0-9]+", text)
            places = [n for n, w in enumerate(words) if w == "idiot"]
            assert toxicity.quoted(text.encode(), places) == plain_quoted(text, places)


def test_a_long_line_of_hits_takes_linear_time():
    match = toxicity.Matcher(toxicity.Model(terms={"idiot": 3.0}))
    took = []
    for n in (20_000, 80_000):
        text = b'you idiot and "idiot" they said so ' * n
        start = time.process_time()
        toxicity.features(text, match)
        took.append(time.process_time() - start)
    assert took[1] < 10 * took[0] + 1


def test_printed_quotation_marks_and_apostrophes():
    match = toxicity.Matcher(toxicity.Model(terms={"idiot": 3.0}))
    got = toxicity.features("the word “idiot” and «idiot» are old".encode(), match)
    assert got[0] == 0 and got[3] > 0
    assert toxicity.features("you’re an idiot…".encode(), match)[0] > 0


def test_the_model_is_the_same_on_every_run(spark, sf01):
    docs, labels = (spark.read.parquet(f"{sf01}/{t}.parquet") for t in ("documents", "labels"))
    one, two = toxicity.fit(docs, labels), toxicity.fit(docs.repartition(5), labels)
    assert one == two and one.terms


def test_no_harmless_neighbour_is_dropped(spark):
    near = sorted({"zogwort"[:k] + c + "zogwort"[k + 1 :] for k in range(7) for c in "abcdefghijklmnopqrstuvwxyz"} - {"zogwort"})
    docs = [(n, "you zogwort and murkel", 1) for n in range(20)] + [(20 + n, f"you {w} and more", 0) for n, w in enumerate(near)]
    df = spark.createDataFrame(docs, "doc_id long, text string, toxic int")
    model = toxicity.fit(df.select("doc_id", "text"), df.select("doc_id", "toxic"))
    assert set(model.terms) | set(model.folded) == {"zogwort", "murkel"}
    assert set(near) <= model.harmless


def test_edges(spark):
    docs = spark.createDataFrame([(1, None, 0.5), (1, None, 0.5), (2, "", 0.5), (None, "you fool", 0.5), (3, "x " * 300_000, 0.5)], "doc_id long, text string, toxicity double")
    labels = spark.createDataFrame([(1, 1), (1, 0), (2, None), (None, 1), (9, 1)], "doc_id long, toxic int")
    for y in (labels, labels.where("false")):
        out = toxicity.score(docs, toxicity.fit(docs, y))
        assert out.count() == 5 and out.where("toxicity between 0 and 1").count() == 5
    assert toxicity.score(docs.where("false"), toxicity.Model()).count() == 0
