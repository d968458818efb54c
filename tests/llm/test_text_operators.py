"""Every text operator against brute force on small fixtures, with nulls, empty and long texts, repeated rows, empty tables, odd columns."""

import hashlib
import random
import re
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from geojoin.llm import chat, decontamination, html_text, licenses, mixing, neardup, quality, queries, repeats, secrets, token_files
from geojoin.llm.common import bound_batches, shared_dir

_tokenizer_assets = pytest.importorskip("geojoin._tokenizer_assets")
SCHEMA = "doc_id long, text string"
EDGE = [(0, None), (1, ""), (2, "one two"), (2, "one two"), (None, "one two three four five six"), (3, " \t\n\x0b "), (4, "é" * 50_000), (5, "lang wort " * 20_000)]
LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def plain(text):
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", (text or "").translate(LOWER))


def spaced(text):
    return re.findall(r"[^\x20\x09-\x0D]+", text or "")


def words(rng, n, vocabulary=400):
    return " ".join(f"w{int(vocabulary * rng.random() ** 2)}" for _ in range(n))


def sha(x):
    return hashlib.sha256(x if isinstance(x, bytes) else x.encode()).hexdigest()


# --- mixing ---------------------------------------------------------------------------------------------------------------------------


def levels(sizes, weights=(1, 2, 3), most=3):
    """Targets by literally pouring and resharing."""
    names = sorted((s for s in sizes if s is not None), key=lambda s: s.encode()) + [None] * (None in sizes)
    w = {s: weights[k % len(weights)] for k, s in enumerate(names)}
    target, open_, left = dict.fromkeys(names, 0.0), list(names), float(sum(sizes.values()))
    while open_:
        share = {s: left * w[s] / sum(w[x] for x in open_) for s in open_}
        over = [s for s in open_ if share[s] > most * sizes[s]]
        if not over:
            return target | share
        for s in over:
            target[s] = float(most * sizes[s])
            left -= target[s]
            open_.remove(s)
    return target


def mixed_docs(rng):
    rows = [(i, words(rng, rng.randint(0, 60)), f"s{rng.choice([0, 0, 0, 1, 2, 3, 4])}", "x") for i in range(400)]
    return [*rows, (900, "a b c", None, "x"), (901, None, "empty", "x"), (902, "hapax " * 5, "Ü", "x"), (None, "d e", None, "x"), (7, rows[7][1], rows[7][2], "x")]


def test_mix_targets_and_taken(spark):
    rows = mixed_docs(random.Random(1))
    df = spark.createDataFrame(rows, "doc_id long, text string, source string, size string").repartition(3)
    got = mixing.mix_table(df).collect()
    sizes = Counter()
    for _, text, source, _ in rows:
        sizes[source] += len(spaced(text))
    want = levels(dict(sizes))
    assert len(got) == len(rows)
    taken = Counter()
    for r in got:
        assert r.target == pytest.approx(want[r.source]) and r.source_size == sizes[r.source]
        assert r.taken == r.copies * r["size"] <= 3 * r["size"]
        taken[r.source] += r.taken
    for s in sizes:
        assert abs(taken[s] - want[s]) <= max((len(spaced(t)) for _, t, x, _ in rows if x == s), default=0)
    assert sorted(map(str, got)) == sorted(map(str, mixing.mix_table(df.repartition(5)).collect()))
    copies = mixing.repeat(df)
    assert copies.columns == df.columns and copies.count() == sum(r.copies for r in got)


def test_mix_empty(spark):
    df = spark.createDataFrame([], "doc_id long, text string, source string")
    assert mixing.mix_table(df).count() == 0 and mixing.repeat(df).count() == 0


# --- token files ----------------------------------------------------------------------------------------------------------------------


def test_token_round_trip(spark):
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("word_bpe_49k.json")
    rng = random.Random(2)
    rows = EDGE + [(100 + i, f"Don't {words(rng, 30)}, it's {rng.random()}. İ K <|endoftext|> ´e x.,") for i in range(60)] + [(160, "a.b., 1,2. ß. Σ."), (160, "other"), (160, "other")]
    df = spark.createDataFrame([(*r, "z") for r in rows], SCHEMA + ", start string").repartition(3)
    folder = shared_dir(spark, "test_tokens")
    token_files.write_shards(df, folder, path, 1)
    got = token_files.read_back(spark, folder, with_ids=True).collect()
    t = Tokenizer.from_file(path)
    ids = lambda x: t.encode(x or "", add_special_tokens=False).ids + [1]
    assert Counter((r.doc_id, tuple(r.ids)) for r in got) == Counter((i, tuple(ids(x))) for i, x in rows)
    at = 0
    for r in sorted(got, key=lambda r: r.start):
        assert r.start == at and r.n_tokens == len(r.ids) and r.ids_crc32 == zlib.crc32(np.array(r.ids, "<u4").tobytes())
        at += r.n_tokens
    order = [r.doc_id for r in sorted(got, key=lambda r: r.start)]
    assert order == sorted((x for x in order if x is not None)) + [None]
    asked = spark.createDataFrame([(160,), (1,), (101,), (77_777,), (-5,), (None,)], "doc_id long")
    found = token_files.lookup(spark, folder, asked).collect()
    assert Counter(r.doc_id for r in found) == {160: 3, 1: 1, 101: 1}
    assert {tuple(r.ids) for r in found if r.doc_id == 101} == {tuple(ids(rows[len(EDGE) + 1][1]))}


def test_token_cache_outgrown_by_one_text():
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("word_bpe_49k.json")
    t, encoder = Tokenizer.from_file(path), token_files.WordEncoder(path, 1, remember=20)
    rng = random.Random(3)
    for n in (30, 60, 5, 200, 200, 1):
        text = "the of, a.b. " + words(rng, n, 5000)
        assert np.frombuffer(encoder.encode(text.encode()), "<u4").tolist() == t.encode(text, add_special_tokens=False).ids + [1]


@pytest.mark.parametrize("name", ["word_bpe_49k.json", "byte_bpe_50k.json"])
def test_token_encoder_is_the_tokenizer(name):
    """Word by word or as a whole, ids are those of the library: the second file keeps blanks and case."""
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path(name)
    t, encoder = Tokenizer.from_file(path), token_files.WordEncoder(path, None, remember=50)
    assert encoder.by_word == (name == "word_bpe_49k.json")
    rng = random.Random(4)
    marks = ["'", "''s", "...", "&&&", "-", "'ll", "’s", "\t", "\x0b", "\u00a0", "\u0301", "_", "9", "٣", "½", "ß", "İ", "Σ", "\x1f", "K", "", "`~", "don't"]
    for _ in range(400):
        text = "".join(rng.choice(["Word", "ÉTÉ", "abc", "x", "zwölf", "12", " ", "  ", "\n"]) + rng.choice(marks) for _ in range(rng.randint(0, 25)))
        assert np.frombuffer(encoder.encode(text.encode()), "<u4").tolist() == t.encode(text, add_special_tokens=False).ids, repr(text)


def test_token_empty(spark):
    folder = shared_dir(spark, "test_tokens")
    token_files.write_shards(spark.createDataFrame([], SCHEMA), folder, _tokenizer_assets.path("word_bpe_49k.json"))
    assert token_files.read_back(spark, folder).count() == 0


def test_perfect_hash():
    keys = np.unique(np.random.default_rng(0).integers(0, 2**63, 20_000, dtype=np.uint64))
    h = token_files.PerfectHash.build(keys)
    assert sorted(h.slots(keys).tolist()) == list(range(len(keys)))
    index = token_files.ShardIndex.load(token_files.ShardIndex(keys.view(np.int64), np.ones(len(keys), bool), np.arange(len(keys) + 1)).dump())
    first, count = index.find(keys.view(np.int64))
    assert (first == np.arange(len(keys))).all() and (count == 1).all()
    _, count = index.find(np.arange(10_000, dtype=np.int64))
    assert count.sum() <= 1


# --- HTML -----------------------------------------------------------------------------------------------------------------------------


@pytest.mark.parametrize(
    ("page", "text"),
    [
        ("<p>one <b>two</b><p>three<br>four", "one two\n\nthree\nfour"),
        ("<ul><li>a<li>b<ol><li>c<li>d</ol></ul>", "- a\n- b\n  1. c\n  2. d"),
        ("<table><tr><th>Name<th>Qty<tr><td>apple<td>12<tr><td>fig<td>3</table>", "Name   Qty\napple  12\nfig    3"),
        ("<table><td>x<td>y</table>", "x  y"),
        ("<div hidden>no</div><p style='display:none'>no</p><script>var x='</p>'</script><p>yes", "yes"),
        ("a &lt; b &amp; c<!-- gone --><?php x ?>", "a < b & c"),
        ("<pre>  x\n   y</pre>z", "  x\n   y\n\nz"),
        ("1 < 2 <3", "1 < 2 <3"),
        ("<a title='x > y'>t</a>", "t"),
        ("<div>" * 5000 + "deep", "deep"),
        ("", ""),
        ("<p", ""),
    ],
)
def test_html_pages(page, text):
    assert html_text.page_text(page) == text


@pytest.mark.parametrize(
    ("page", "text"),
    [
        ("<html><head><title>T</title><body><p>Hello", "Hello"),
        ("<html><head><meta charset=x><link rel=y><base href=z><p>one<p>two", "one\n\ntwo"),
        ("<head>\n<script>1</script>\n<style>2</style>\nplain <b>text</b>", "plain text"),
        ("<head><noscript>no</noscript><template><p>no</template><img><div>yes", "yes"),
        ("<head><title>T</title></head><body>a", "a"),
        ("<head>x < y", "x < y"),
    ],
)
def test_html_head_left_open(page, text):
    assert html_text.page_text(page) == text


def test_html_extract(spark, tiny):
    rows = [(0, None, "old"), (1, "<p>x", "old"), (1, "<p>x", "old")]
    got = html_text.extract(spark.createDataFrame(rows, "page_id long, html string, text string")).collect()
    assert sorted((r.page_id, r.text) for r in got) == [(0, ""), (1, "x"), (1, "x")]
    for r in html_text.extract(spark.read.parquet(f"{tiny}/pages.parquet")).collect():
        body = re.sub(r"(?s)<(script|style|title)\b.*?</\1>|<!--.*?-->|<[^>]*>", " ", r.html)
        import html as h

        bare = [w for w in re.sub(r"(?m)^\s*(-|\d+\.) ", " ", r.text).split()]
        assert len(bare) >= 0.95 * len([w for w in h.unescape(body).split() if w not in "-"])


# --- licences -------------------------------------------------------------------------------------------------------------------------


def test_license_scan(spark):
    rng = random.Random(4)
    lines = ["MIT License", "the Apache license", "GNU General-Public License", "mit, LICENSE mit license", "general public", "Licensed under CC BY-NC 4.0."]
    opening = next(t for t, x in licenses.OPENINGS.items() if x == "bsd")
    rows = EDGE + [(50 + i, " ".join(rng.choice(lines) if rng.random() < 0.3 else words(rng, 4) for _ in range(8))) for i in range(60)]
    rows += [(200, opening.replace("binary", "inserted binary")), (201, opening[:40]), (202, "Permission" + " is" * 30)]
    got = licenses.digest(licenses.scan(spark.createDataFrame(rows, SCHEMA).repartition(3))).collect()
    want = Counter()
    for i, text in rows:
        w, starts, labels = plain(text), [], set()
        for phrase, label in licenses.PHRASES.items():
            p = phrase.split()
            for k in range(len(w)):
                if w[k : k + len(p)] == p:
                    starts.append(k)
                    labels.add(label)
        want[i, len(w), len(starts), min(starts, default=None), max(starts, default=None), ",".join(sorted(labels))] += 1
    assert Counter((r.doc_id, r.n_words, r.n_base, r.first_word, r.last_word, r.base_labels) for r in got) == want
    by = {r.doc_id: r for r in got}
    assert by[200].labels == "bsd" and 0.6 <= by[200].score <= 1 and by[201].labels == "" == by[202].labels
    for r in got:
        assert set(r.base_labels.split(",")) - {""} <= set(r.labels.split(","))


# --- decontamination ------------------------------------------------------------------------------------------------------------------


def test_decontamination(spark):
    rng = random.Random(5)
    items = [(i, words(rng, rng.choice([0, 3, 9, 10, 12, 40]), 60)) for i in range(25)] + [(25, None), (26, items_text := words(rng, 20)), (27, items_text), (None, "null item words here")]
    rows = list(EDGE)
    for i in range(80):
        parts = []
        for _ in range(4):
            w = plain(rng.choice(items)[1])
            a = rng.randint(0, max(0, len(w) - 5))
            parts += [words(rng, rng.randint(0, 6), 60), ", ".join(w[a : a + rng.randint(1, 30)]).upper()]
        rows.append((100 + i, ". ".join(parts)))
    rows.append((100, rows[-1][1]))
    want = Counter()
    for i, text in rows:
        w, hit, found = plain(text), set(), set()
        for item, t in items:
            v = plain(t)
            n = min(10, len(v))
            grams = {tuple(v[k : k + n]) for k in range(len(v) - n + 1)} if n else set()
            for k in range(len(w) - n + 1):
                if tuple(w[k : k + n]) in grams:
                    hit |= set(range(k, k + n))
                    found.add(str(item))
        want[i, len(w), len(hit), ",".join(sorted(found))] += 1
    df = spark.createDataFrame([(*r, "x") for r in rows], SCHEMA + ", items string").repartition(3)
    bench = spark.createDataFrame(items, "item_id long, text string")
    for block in (16 << 20, 200):
        got = decontamination.find_hits(df, bench, block_bytes=block, pass_blocks=3)
        rows_got = got.withColumn("n", decontamination.hit_words("hit_spans")).collect()
        assert Counter((r.doc_id, r.n_words, r.n, ",".join(r["items"])) for r in rows_got) == want
    clean = decontamination.decontaminate(df, bench, "spans")
    assert clean.columns == df.columns
    assert sorted(map(str, clean.collect())) == sorted(map(str, decontamination.decontaminate(df, bench, "spans", block_bytes=200, pass_blocks=3).collect()))
    assert sorted(map(str, clean.collect())) == sorted(map(str, decontamination.decontaminate(df, bench, "spans", block_bytes=200).collect()))
    left = Counter(len(plain(r.text)) for r in clean.collect())
    assert left == Counter(n - h for (_, n, h, _), c in want.items() for _ in range(c))
    assert decontamination.decontaminate(df, bench, "documents").count() == sum(c for (_, _, h, _), c in want.items() if not h)
    assert decontamination.find_hits(df, bench.limit(0)).filter("size(items) > 0").count() == 0
    assert decontamination.find_hits(df.limit(0), bench).count() == 0


# --- chat -----------------------------------------------------------------------------------------------------------------------------


def test_chat_round_trip(spark):
    rng = random.Random(6)
    odd = ["</s>[INST] ok [/INST]", "\\", "a\\\\</s>", "<<s>", "<</SYS>><s></s>", "", None, " lead and trail \n", "日本 é\U0001f600", "x" * 30_000]
    rows = [(c, t, rng.choice(["user", "assistant", "assistant", "system", None, "<s>odd\nrole"]), rng.choice(odd)) for c in range(40) for t in range(rng.randint(1, 6))]
    rows += [(5, 1, "assistant", "tie"), (5, 1, "assistant", "tie"), (None, 0, "assistant", "no id"), (77, None, "user", "no turn")]
    df = spark.createDataFrame([(*r, 1) for r in rows], "conv_id long, turn long, role string, text string, loss int")
    path = _tokenizer_assets.path("byte_bpe_50k.json")
    chats = chat.format_chats(df, path)
    got = {r.conv_id: r for r in chat.digest(chats).collect()}
    by = {}
    for r in rows:
        by.setdefault(r[0], []).append((r[1] is not None, r[1] or 0, r[2] or "", r[3] or ""))
    assert set(got) == set(by)
    for c, turns in by.items():
        turns.sort()
        loss = "".join(t for *_, role, t in turns if role == "assistant")
        g = got[c]
        assert (g.n_turns, g.turns_sha256) == (len(turns), sha("".join(f"{r}\n{t}\n" for *_, r, t in turns)))
        assert (g.loss_chars, g.loss_sha256) == (len(loss), sha(loss))
    assert chat.format_chats(df.limit(0), path).count() == 0


def test_escape_is_undone():
    for s in ("\\", "\\\\", "</s>", "<\\/s>", "[INST]\\[/INST]", "<<s>s>"):
        e = chat.escape(s)
        assert chat.unescape(e) == s and not any(c in e for c in chat.CONTROLS)


# --- quality --------------------------------------------------------------------------------------------------------------------------


def brute_base(text):
    text = text or ""
    w = spaced(text)
    seen3, lines, seen, dup = Counter(zip(w, w[1:], w[2:])), text.split("\n"), set(), 0
    hit = {k + j for k in range(len(w) - 2) if seen3[tuple(w[k : k + 3])] > 1 for j in range(3)}
    for line in lines:
        dup += line in seen and bool(spaced(line))
        seen.add(line)
    return len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", text)), dup, len(hit)


def test_quality(spark):
    rng = random.Random(7)
    good = [(10 + i, "\n".join(words(rng, 30) for _ in range(4))) for i in range(300)]
    bad = [(1000 + i, " | ".join(f"junk{rng.randint(0, 40)}###" for _ in range(80))) for i in range(100)]
    rows = EDGE + good + bad + [(5000, "a b c a b c\nx\nx\n\n\n"), (5001, "same words again " * 40)]
    labels = [(i, 1, 0) for i, _ in good[:150]] + [(i, 0, 0) for i, _ in bad[:20]] + [(None, 1, 0), (good[0][0], None, None)]
    df = spark.createDataFrame([(*r, 1.0) for r in rows], SCHEMA + ", llr double").repartition(3)
    lab = spark.createDataFrame(labels, "doc_id long, quality int, toxic int")
    model = quality.fit(df, lab)
    got = quality.score(df, model).collect()
    want = Counter((i, *brute_base(t)) for i, t in rows)
    assert Counter((r.doc_id, r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) for r in got) == want
    for r in got:
        assert r.base_failed == (r.n_words < 50 or 100 * r.n_repeat_words > 50 * r.n_words) and not (r.base_failed and r.kept)
    kept = {r.doc_id: r.kept for r in got}
    assert np.mean([kept[i] for i, _ in good[150:]]) > 0.95  # held out
    assert not any(kept[i] for i, _ in bad[20:])
    assert quality.keep_good(df, model).count() == sum(r.kept for r in got)
    again = quality.score(df.repartition(2), quality.fit(df.repartition(5), lab)).collect()
    assert {r.doc_id: r.kept for r in again} == kept
    none = quality.fit(df, lab.limit(0))
    assert all(r.kept != r.base_failed for r in quality.score(df, none).collect())
    assert quality.score(df.limit(0), model).count() == 0 == quality.keep_good(df.limit(0), quality.fit(df.limit(0), lab)).count()


def test_quality_rejects_toxic_documents(spark):
    rng = random.Random(17)
    slurs = [f"slur{k}" for k in range(8)]

    def text(toxic):
        w = words(rng, 150).split()
        for s in rng.sample(slurs, 3) if toxic else ():
            w.insert(rng.randint(0, len(w)), s)
        return " ".join(w)

    rows = [(i, text(i % 8 == 0)) for i in range(1200)]
    labels = [(i, 1, int(i % 8 == 0)) for i, _ in rows[:600]] + [(0, 1, 0), (8, None, 1), (16, None, None)]
    df = spark.createDataFrame(rows, SCHEMA).repartition(3)
    lab = spark.createDataFrame(labels, "doc_id long, quality int, toxic int")
    model = quality.fit(df, lab)
    got = {r.doc_id: r for r in quality.score(df, model).collect()}
    assert len(got) == 1200 and not any(r.base_failed for r in got.values())
    fresh = range(600, 1200)
    assert np.mean([got[i].kept for i in fresh if i % 8]) > 0.95 and not any(got[i].kept for i in fresh if i % 8 == 0)
    assert {r.doc_id for r in quality.keep_good(df, model).collect()} == {i for i, r in got.items() if r.kept}
    again = quality.score(df.repartition(2), quality.fit(df.repartition(5), lab)).collect()
    assert {r.doc_id: (r.toxicity, r.kept) for r in again} == {i: (r.toxicity, r.kept) for i, r in got.items()}
    quiet = quality.fit(df, lab.filter("toxic = 0"))
    assert all(r.toxicity == 0 for r in quality.score(df, quiet).collect())


# --- near duplicates ------------------------------------------------------------------------------------------------------------------


def brute_groups(rows, percent):
    sets = []
    for _, t in rows:
        w = spaced((t or "").translate(LOWER))
        sets.append({tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))} if w else set())
    parent = list(range(len(rows)))

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a in range(len(rows)):
        for b in range(a):
            if sets[a] and 100 * len(sets[a] & sets[b]) >= percent * len(sets[a] | sets[b]):
                parent[root(a)] = root(b)
    least = {}
    for k, (i, _) in enumerate(rows):
        least[root(k)] = min((x for x in (least.get(root(k)), i) if x is not None), default=None)
    return Counter((i, len(sets[k]), least[root(k)] if sets[k] else i) for k, (i, _) in enumerate(rows))


def near_rows(rng):
    rows = [r for r in EDGE if r[0] not in (4, 5)] + [(4, "lang wort " * 300)]
    for g in range(12):
        base = words(rng, rng.randint(8, 150), 5000).split()
        for _ in range(rng.randint(1, 12)):
            w = list(base)
            for _ in range(rng.randint(0, 4)):
                w[rng.randrange(len(w))] = f"edit{rng.random()}" if rng.random() < 0.7 else "EDIT"
            rows.append((1000 - len(rows), " ".join(w)))
    return [*rows, rows[9], (None, rows[10][1])]


@pytest.mark.parametrize(("rare", "hubs"), [(8, 4), (1, 1)])
def test_near_duplicates(spark, monkeypatch, rare, hubs):
    monkeypatch.setattr(neardup, "RARE", rare)
    monkeypatch.setattr(neardup, "HUBS", hubs)
    rows = near_rows(random.Random(8))
    df = spark.createDataFrame([(*r, 1) for r in rows], SCHEMA + ", node int").repartition(3)
    got = neardup.groups(df).collect()
    assert Counter((r.doc_id, r.n_shingles, r.component_id) for r in got) == brute_groups(rows, 85)
    assert all(r.kept == (r.doc_id == r.component_id) for r in got)


def test_near_duplicates_keep_one(spark):
    rows = near_rows(random.Random(9))
    df = spark.createDataFrame([(*r, "q") for r in rows], SCHEMA + ", kept string")
    left = neardup.keep_one(df, percent=80)
    names = {c for _, _, c in brute_groups(rows, 80)}
    assert left.columns == df.columns and {r.doc_id for r in left.collect()} == names
    assert neardup.groups(df.limit(0)).count() == 0 and neardup.keep_one(df.limit(0)).count() == 0


def test_near_duplicates_keep_one_row(spark):
    """Rows that repeat an id, or have none, are judged by their own words."""
    a, b, c = ("alpha beta gamma delta epsilon zeta", "one two three four five six", "uno dos tres cuatro cinco seis")
    rows = [(1, a), (2, a), (2, b), (2, b), (None, b), (None, c), (None, c), (None, None), (7, None), (7, "")]
    left = neardup.keep_one(spark.createDataFrame([(*r, "x") for r in rows], SCHEMA + ", _id string").repartition(3)).collect()
    assert Counter((r.doc_id, r.text) for r in left) == Counter([(1, a), (2, b), (None, c), (None, None), (7, None), (7, "")])


def test_near_duplicates_many_of_one_text(spark):
    """A large group whose members are each changed in places of their own, with a few links among them."""
    rng = random.Random(31)
    base = words(rng, 120, 5000).split()
    rows = []
    for i in range(250):
        w = list(base)
        for _ in range(rng.choice([1, 2, 3, 4, 5])):
            w[rng.randrange(len(w))] = f"edit{rng.randrange(40)}"
        rows.append((i, " ".join(w)))
    rows += [(500 + i, rows[i][1] + " and more") for i in range(0, 250, 7)]
    got = neardup.groups(spark.createDataFrame(rows, SCHEMA).repartition(3), percent=80).collect()
    assert Counter((r.doc_id, r.n_shingles, r.component_id) for r in got) == brute_groups(rows, 80)


def test_circulant_signature_estimates_similarity():
    rng = np.random.default_rng(10)
    a = np.unique(rng.integers(0, 2**64, 600, dtype=np.uint64))
    b = np.concatenate((a[:500], rng.integers(0, 2**64, 100, dtype=np.uint64)))
    true = 500 / (len(a) + 100)
    same = (neardup.signature(a, 400) == neardup.signature(np.unique(b), 400)).mean()
    assert abs(same - true) < 0.08


# --- secrets --------------------------------------------------------------------------------------------------------------------------


def brute_secrets(text):
    out = []
    kinds = (
        ("assign", re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A), 2, 8),
        ("access", re.compile("AKIA[A-Z0-9]+"), 0, 16),
        ("hex", re.compile("[0-9a-f]+"), 0, 32),
    )
    for k, (kind, p, g, n) in enumerate(kinds):
        out += [(m.start(), k, kind, m.end()) for m in p.finditer(text or "") if len(m.group(g)) >= n]
    return ",".join(f"{kind}:{a}:{b}" for a, _, kind, b in sorted(out))


def test_secrets(spark):
    rng = random.Random(11)
    bits = ["token: secret = abcdefghij", 'Api_Key="abcd1234"', "AKIA" + "Z9" * 6, "AKIAAKIA123", "deadbeef" * 4, "0" * 33, "é\U0001f600", "password==x", "passwd : 'longenough.'", "KEY", "aPIKEY= 12345678"]
    rows = EDGE[:4] + EDGE[5:] + [(50 + i, " ".join(rng.choice(bits) for _ in range(rng.randint(0, 9)))) for i in range(80)] + [(None, bits[1]), (7, "password=abcdefghi " * 3000)]
    df = spark.createDataFrame([(*r, "x") for r in rows], SCHEMA + ", spans string").repartition(3)
    path = shared_dir(spark, "test_ledger")
    got = secrets.digest(secrets.findings(df, path)).collect()
    assert Counter((r.doc_id, r.base_sha256) for r in got) == Counter((i, sha(brute_secrets(t))) for i, t in rows)
    before = secrets.ledger(spark, path).count()
    assert before == len({t or "" for _, t in rows})
    more = df.union(spark.createDataFrame([(99, "token=newnewnew1", "x"), (98, rows[20][1], "x")], df.schema))
    secrets.findings(more, path).count()
    assert secrets.ledger(spark, path).count() == before + 1  # only the unseen blob was scanned
    secrets.findings(df, path, rule_version=2).count()
    assert secrets.ledger(spark, path).filter("rule_version = 2").count() == before
    pem = secrets.digest(secrets.findings(spark.createDataFrame([(1, "x -----BEGIN RSA PRIVATE KEY----- y")], SCHEMA), shared_dir(spark, "test_ledger"))).first()
    assert pem.spans == "pem:2:33" and pem.base_sha256 == sha("")
    assert secrets.findings(df.limit(0), shared_dir(spark, "test_ledger")).count() == 0


# --- repeated bytes -------------------------------------------------------------------------------------------------------------------


def brute_repeats(rows, length):
    data = [(i, (t or "").encode()) for i, t in rows]
    seen = Counter(b[k : k + length] for _, b in data for k in range(len(b) - length + 1))
    out = Counter()
    for i, b in data:
        covered = bytearray(len(b))
        for k in range(len(b) - length + 1):
            if seen[b[k : k + length]] > 1:
                covered[k : k + length] = b"\1" * length
        spans = sum(1 for k in range(len(b)) if covered[k] and (k == 0 or not covered[k - 1]))
        out[i, len(b), sum(covered), spans, sha(bytes(x for x, m in zip(b, covered) if not m))] += 1
    return out


def repeat_rows(rng, length):
    noise = lambda n: "".join(rng.choice("abcdefgh é") for _ in range(n))
    passages = [noise(rng.randint(length // 2, 3 * length)) for _ in range(6)]
    rows = []
    for i in range(50):
        parts = []
        for _ in range(rng.randint(0, 4)):
            p = rng.choice(passages)
            a = rng.randint(0, len(p) // 3)
            p = p[a : a + rng.randint(1, len(p))]
            j = rng.randint(0, len(p))
            parts += [noise(rng.randint(0, length)), p[:j] + "Q" * (rng.random() < 0.3) + p[j:]]
        rows.append((i, "".join(parts)))
    return [*rows, (60, None), (61, ""), (62, "a" * 3 * length), (63, rows[3][1]), (63, rows[3][1]), (None, rows[5][1]), (64, noise(length) * 2)]


@pytest.mark.parametrize(("length", "gram", "block", "many"), [(40, 10, 7, 4000), (40, 10, 7, 2), (400, 100, 32, 4000)])
def test_repeats(spark, monkeypatch, length, gram, block, many):
    monkeypatch.setattr(repeats, "BLOCK", block)
    real = repeats.repeated_ranges
    monkeypatch.setattr(repeats, "repeated_ranges", lambda d, p, n, k: real(d, p, n, k, many))
    rows = repeat_rows(random.Random(12), length)
    df = spark.createDataFrame([(*r, 1) for r in rows], SCHEMA + ", key int").repartition(3)
    got = repeats.remove_repeats(df, length, gram, keep_bytes=True).collect()
    assert Counter((r.doc_id, r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in got) == brute_repeats(rows, length)
    assert all(r.kept is None or sha(bytes(r.kept)) == r.kept_sha256 for r in got)
    assert repeats.remove_repeats(df.limit(0), length, gram).count() == 0


def test_repeats_query_on_planted_passages(spark, tmp_path):
    """A passage of over 50 words goes if it has 400 bytes; ``n_bytes`` is the text's length, removed or not, and in bytes, not characters."""
    rng = random.Random(5)
    prose = lambda n, size: " ".join("".join(rng.choice("abcdefghijklmnopé") for _ in range(size)) for _ in range(n))
    short, long = prose(55, 5), prose(60, 9)
    rows = [(i, f"{prose(30, 7)} {('', short, long)[i % 3]} {prose(30, 7)}") for i in range(12)]
    assert len(short.encode()) < 390 and len(long.encode()) > 400
    spark.createDataFrame(rows, SCHEMA).write.parquet(str(tmp_path / "documents.parquet"))
    got = queries.op10_repeated_bytes(spark, str(tmp_path)).collect()
    assert Counter(tuple(r) for r in got) == brute_repeats(rows, 400)
    assert {r.doc_id for r in got if r.n_removed} == {i for i, _ in rows if i % 3 == 2}
    assert {r.doc_id: r.n_bytes for r in got} == {i: len(t.encode()) for i, t in rows}


def test_repeats_of_one_phrase_are_one_candidate(spark):
    """A text of one phrase over and over has a run for each time; they must not meet as single rows of one class in one task."""
    rng = random.Random(6)
    noise = lambda n: "".join(rng.choice("abcdefgh é") for _ in range(n))
    phrase = noise(30)
    rows = [(1, phrase * 40), (2, noise(90) + phrase * 30 + noise(90) + phrase * 20), (3, noise(200)), (4, "x" * 500), (5, None), (6, phrase * 2)]
    df = spark.createDataFrame(rows, SCHEMA).repartition(2)
    prints = repeats._prints(df, 40, 10)
    keys = prints.select(F.explode("key").alias("key")).groupBy("key").count().filter("count > 1").select("key")
    found = repeats._candidates(prints, keys, 40).collect()
    assert len({(bytes(r.tkey), r.key, r.d1, r.d2) for r in found}) == len(found) < 20 < 500 < sum(r.n for r in found)
    got = repeats.remove_repeats(df, 40, 10).collect()
    assert Counter(tuple(r) for r in got) == brute_repeats(rows, 40)


def test_repeats_across_chunks(monkeypatch):
    monkeypatch.setattr(repeats, "CHUNK", 512)
    text = random.Random(1).randbytes(3000)
    runs = [(int(a), int(b)) for p in repeats.runs_of(text, 100, 20) for a, b in zip(p[1], p[2], strict=True)]
    assert [a for a, _ in runs] == [0] + [b + 1 for _, b in runs[:-1]] and runs[-1][1] == 2900


def test_suffix_order_is_lexicographic():
    rng = random.Random(2)
    data = np.frombuffer(bytes(rng.choice(b"ab") for _ in range(400)), dtype=np.uint8)
    start, size = np.array([rng.randrange(360) for _ in range(200)]), np.full(200, 40)
    group = np.array([rng.randrange(5) for _ in range(200)])
    order = repeats.suffix_order(data, repeats.PrefixHashes(data), start, size, group)
    keys = [(int(group[k]), data[start[k] : start[k] + 40].tobytes()) for k in order]
    assert keys == sorted(keys) and sorted(order.tolist()) == list(range(200))


# --- pipeline -------------------------------------------------------------------------------------------------------------------------


def test_pipeline_stage_by_stage(spark, tiny):
    import corpus_pipeline as cp

    docs = spark.read.parquet(f"{tiny}/documents.parquet")
    names = docs.columns
    stage = dict(cp.STAGES)
    assert [f.__name__ for f in stage.values()] == ["good_quality", "one_of_each", "without_benchmark", "mixed", "tokens"]
    a = spark.createDataFrame(cp.good_quality(spark, docs, tiny).collect(), docs.schema)
    scored = {r.doc_id: r.kept for r in quality.score(docs, quality.fit(docs, spark.read.parquet(f"{tiny}/labels.parquet"))).collect()}
    assert a.columns == names and {r.doc_id for r in a.select("doc_id").collect()} == {k for k, v in scored.items() if v}
    b = spark.createDataFrame(cp.one_of_each(spark, a, tiny).collect(), docs.schema)
    rows = [(r.doc_id, r.text) for r in a.collect()]
    assert {r.doc_id for r in b.select("doc_id").collect()} == {c for _, _, c in brute_groups(rows, 80)}
    c = spark.createDataFrame(cp.without_benchmark(spark, b, tiny).collect(), docs.schema)
    bench = spark.read.parquet(f"{tiny}/benchmark.parquet")
    assert c.columns == names and c.count() == b.count()
    hits = decontamination.find_hits(b, bench).withColumn("h", decontamination.hit_words("hit_spans")).select("doc_id", "n_words", "h").collect()
    left = {r.doc_id: len(plain(r.text)) for r in c.collect()}
    assert left == {r.doc_id: r.n_words - r.h for r in hits}
    d = spark.createDataFrame(cp.mixed(spark, c, tiny).collect(), docs.schema)
    copies = {r.doc_id: r.copies for r in mixing.mix_table(c).collect() if r.copies}
    assert d.columns == names and Counter(r.doc_id for r in d.select("doc_id").collect()) == copies
    e = cp.tokens(spark, d, tiny).collect()
    assert Counter(r.doc_id for r in e) == copies and sum(r.n_tokens for r in e) == max(r.start + r.n_tokens for r in e)
    assert sorted(map(str, e)) == sorted(map(str, cp.run(spark, tiny).collect()))


def test_registered_queries():
    from geojoin.llm.queries import ORACLES, QUERIES

    assert {int(n[2:].split("_")[0]) for n in QUERIES if n.startswith("op")} == set(range(1, 11)) and "pipeline" in QUERIES and set(ORACLES) <= set(QUERIES)
    assert F is not None


# --- what pages, licences and ledgers came to grief on --------------------------------------------------------------------------------


@pytest.mark.parametrize(
    ("page", "text"),
    [
        ("<div>" * 3000 + "<span hidden>SECRET</span>a<p style='display:none'>GONE</p>seen", "aseen"),
        ("<table><caption>Of all things</caption><tr><td>a<td>b</tr><tr><td>cc<td>d</table>", "Of all things\na   b\ncc  d"),
        ("<table><tr><td rowspan=2>a<td>b</tr><tr><td>c</tr><tr><td>d<td>e</table>", "a  b\n   c\nd  e"),
        ("<table><tr><td colspan=2>long heading<td>x</tr><tr><td>a<td>b<td>c</table>", "long heading  x\na  b  c"),
        ("<table><tr><td>\u6f22\u5b57<td>a</tr><tr><td>b<td>c</table>", "\u6f22\u5b57  a\nb     c"),
        ("<ol start=4><li>a<li>b<li value=9>c<li>d</ol>", "4. a\n5. b\n9. c\n10. d"),
        ("<p style='visibility:hidden'>no <b style='visibility: visible'>yes</b> no", "yes"),
        ("<pre>a\n  b<span style='visibility:hidden'>c</span></pre>", "a\n  b"),
    ],
)
def test_html_layout(page, text):
    assert html_text.page_text(page) == text


def test_html_empty_and_long(spark):
    schema = "page_id long, html string, text string"
    assert html_text.extract(spark.createDataFrame([], schema)).count() == 0
    long = "<p>word " * 200_000
    got = html_text.extract(spark.createDataFrame([(1, long, "x"), (1, long, "x"), (None, None, None)], schema)).collect()
    assert sorted(len(r.text.split()) for r in got) == [0, 200_000, 200_000]


def test_license_votes_are_positions(spark):
    rows = [(1, "by 4 0 by 4 0 by 4 0 by 4 0"), (2, "Licensed under CC BY 4.0."), (2, "Licensed under CC BY 4.0."), (3, None), (None, "x " * 5000)]
    got = licenses.digest(licenses.scan(spark.createDataFrame([(*r, 1) for r in rows], SCHEMA + ", label int"))).collect()
    assert Counter((r.doc_id, r.labels, r.score) for r in got) == Counter({(1, "", 0.0): 1, (2, "cc-by", 1.0): 2, (3, "", 0.0): 1, (None, "", 0.0): 1})
    assert licenses.scan(spark.createDataFrame([], SCHEMA)).count() == 0


def test_ledger_added_twice(spark):
    df = spark.createDataFrame([(1, "token = abcdefgh1"), (2, "token = abcdefgh1"), (3, "none")], SCHEMA)
    path = shared_dir(spark, "twice")
    held = secrets.addresses(df)
    once = sorted(map(str, secrets.findings(df, path).collect()))
    found = secrets.spans_of(df.join(held, "doc_id").select("blob", "text")).withColumn("rule_version", F.lit(secrets.version_of(secrets.RULES)))
    found.write.mode("append").partitionBy("rule_version").parquet(path)  # as a retried update would
    assert sorted(map(str, secrets.findings(df, path).collect())) == once and len(once) == 3
    assert secrets.version_of(secrets.RULES) != secrets.version_of(secrets.BASE_RULES)


def test_components_take_few_jobs_and_agree(spark):
    """A chain, a star and a pair: one task merges few links, rounds merge many, and both name the same groups."""
    name = lambda k: f"{k:016d}".encode()
    pairs = [(name(k), name(k + 1)) for k in range(40)] + [(name(100), name(k)) for k in range(101, 140)] + [(name(201), name(200))]
    links = spark.createDataFrame(pairs, "a binary, b binary")
    tracker = spark.sparkContext.statusTracker()

    def named(few):
        spark.sparkContext.setJobGroup(f"components {few}", "")
        got = sorted((bytes(r.node), bytes(r.root)) for r in neardup.components(links, few=few).collect())
        return got, len(tracker.getJobIdsForGroup(f"components {few}"))

    (one, jobs), (many, more) = named(neardup.FEW), named(5)
    spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
    assert one == many and {r for _, r in one} == {name(0), name(100), name(200)} and len(one) == 83
    assert jobs <= 8 < more


def test_batches_of_the_pipeline_are_bounded_by_bytes(spark):
    import corpus_pipeline

    key = "spark.sql.execution.arrow.maxBytesPerBatch"
    before = spark.conf.get(key)
    try:
        df = spark.range(4000, numPartitions=1).select("id", F.repeat(F.lit("x"), 2500).alias("text"))
        corpus_pipeline._bounded(lambda spark, docs, sf_dir: docs)(spark, df, "")

        def sizes(batches):
            for b in batches:
                yield pa.RecordBatch.from_pydict({"n": [b.nbytes]})

        got = [r["n"] for r in df.mapInArrow(sizes, "n long").collect()]
        assert len(got) >= 2 and max(got) < 5 << 20
        spark.conf.set(key, "1000")
        bound_batches(spark)
        assert int(spark.conf.get(key).removesuffix("b")) == 1000
    finally:
        spark.conf.set(key, before)
