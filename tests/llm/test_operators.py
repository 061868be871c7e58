"""Each operator against brute force, a round trip or its guarantee, on the awkward cases."""

import collections
import io
import math
import random
import zlib

import numpy as np
import pytest

from ranklens.llm import classlm, license, metricjoin, mixing, packing, quality, tokenstore, triejoin, urlfilter, warc
from ranklens.llm.common import shared_path
from ranklens.llm.components import components
from ranklens.llm.encoding import default_path, word_ids
from tests.llm.fixtures import documents, empty


def rows(df):
    return [tuple(r) for r in df.collect()]


def brute_components(texts, width, num, den):
    sets = []
    for _, text in texts:
        w = (text or "").encode().lower().split()
        sets.append({tuple(w[i : i + width]) for i in range(len(w) - width + 1)} if len(w) >= width else {tuple(w)} if w else set())
    up = {i: i for i, _ in texts}

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for a in range(len(texts)):
        for b in range(a):
            x, y = sets[a], sets[b]
            if x and y and None not in (texts[a][0], texts[b][0]) and den * len(x & y) >= num * len(x | y):
                p, q = find(texts[a][0]), find(texts[b][0])
                up[max(p, q)] = min(p, q)
    return sorted(((i, len(s), find(i)) for (i, _), s in zip(texts, sets, strict=True)), key=repr)


@pytest.mark.parametrize(("width", "num", "den"), [(3, 90, 100), (5, 80, 100), (1, 50, 100)])
def test_shingle_join_is_brute_force(spark, width, num, den):
    random.seed(3)
    words = [f"w{i}" for i in range(300)]
    texts = []
    for i in range(120):
        if i % 4 == 0 or not texts:
            text = random.choices(words, k=random.randint(5, 90))
        else:
            text = list(random.choice(texts)[1].split())
            for _ in range(random.randint(0, 6)):
                text[random.randrange(len(text))] = random.choice(words)
        texts.append((i, " ".join(text)))
    got = triejoin.shingle_components(spark.createDataFrame(texts, "doc_id long, text string"), width, num, den)
    assert sorted(rows(got.select("doc_id", "n_shingles", "component_id")), key=repr) == brute_components(texts, width, num, den)


def test_shingle_join_edge_cases(spark):
    docs = documents(spark)
    got = triejoin.shingle_components(docs, 3, 90, 100)
    texts = [(r.doc_id, r.text) for r in docs.collect()]
    assert sorted(rows(got.select("doc_id", "n_shingles", "component_id")), key=repr) == brute_components(texts, 3, 90, 100)
    assert rows(triejoin.shingle_components(empty(spark))) == []


def test_trie_prunes_without_loss():
    rng = np.random.default_rng(1)
    sets = [np.sort(rng.choice(60, rng.integers(5, 30), replace=False)).astype(np.uint64) for _ in range(60)]
    trie = triejoin.Trie(sets)
    for p in sets[:20]:
        got = set(trie.probe(p, 60, 100, lambda i: True))
        want = {i for i, s in enumerate(sets) if len(np.intersect1d(p, s)) * 100 >= 60 * len(np.union1d(p, s))}
        assert got == want


def test_components_of_a_path(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(60)] + [(70, 71), (5, 5)], "a long, b long")
    got = dict(rows(components(edges)))
    assert {got[i] for i in range(61)} == {0} and got[71] == 70


def test_class_model_beats_unigrams_on_held_out_prose(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    got = classlm.class_scores(docs).where("held_out").agg({"score": "sum", "base_score": "sum"}).first()
    assert got["sum(score)"] > got["sum(base_score)"]


def test_class_model_counts(spark):
    docs = documents(spark)
    got = classlm.class_scores(docs)
    texts = [(r.doc_id, (r.text or "").encode().lower().split() + [b"\n"]) for r in docs.collect()]
    seen = collections.Counter(w for i, ws in texts if not classlm.is_held_out(i) for w in ws)
    total, kinds = sum(seen.values()), len(seen)
    want = sorted(((i, len(ws), sum(w in seen for w in ws), round(sum(math.log10((seen[w] + 0.1) / (total + 0.1 * (kinds + 1))) for w in ws), 6)) for i, ws in texts), key=repr)
    assert sorted(((r.doc_id, r.n_tokens, r.n_known, round(r.base_score, 6)) for r in got.collect()), key=repr) == want
    assert {r.train_tokens for r in got.collect()} == {total}
    assert rows(classlm.class_scores(empty(spark))) == []


def test_most_frequent_words_with_ties(spark):
    counts = spark.createDataFrame([(bytearray(b"w%d" % i), 1 + i % 7 if i else classlm.MANY + 5) for i in range(200)] + [(bytearray(b"x"), classlm.MANY + 9)], "word binary, n long")
    want = sorted(((bytes(r.word), r.n) for r in counts.collect()), key=lambda r: (-r[1], r[0]))
    for limit in (1, 2, 30, 100, 201, 500):
        words, n = classlm.most_frequent(counts, limit)
        assert list(zip(words, n.tolist(), strict=True)) == want[:limit]
    assert classlm.most_frequent(counts.limit(0), 5)[0] == []


def test_an_exchange_holds_no_table_of_all_words_but_its_input():
    import tracemalloc

    rng = np.random.default_rng(2)
    after, before = rng.integers(0, 9, (2, classlm.HEAD, classlm.CLASSES)).astype(float)
    classes = rng.integers(0, classlm.CLASSES, classlm.HEAD)
    tracemalloc.start()
    classlm.exchange(after, before, classes, np.ones(classlm.HEAD, bool))
    most = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert most < 2 * after.nbytes, most


def test_exchange_raises_likelihood():
    rng = np.random.default_rng(0)
    counts = rng.poisson(0.4, (40, 40))
    counts[:20, 20:] += 5
    classes = np.arange(40) % 4

    def sides(c):
        one = np.eye(4)[c]
        return counts @ one, counts.T @ one

    before = classlm.class_likelihood(sides(classes)[0], classes)
    for k in range(6):
        classes = classlm.exchange(*sides(classes), classes, np.arange(40) % 2 == k % 2)
    assert classlm.class_likelihood(sides(classes)[0], classes) > before


def brute_quality(text):
    words = (text or "").encode().split()
    windows = collections.Counter(tuple(words[i : i + 3]) for i in range(len(words) - 2))
    hit = {j for i in range(len(words) - 2) if windows[tuple(words[i : i + 3])] > 1 for j in (i, i + 1, i + 2)}
    lines, dup, seen = (text or "").split("\n"), 0, set()
    for line in lines:
        if line.encode().split():
            dup += line in seen
            seen.add(line)
    return len(words), sum(len(w.decode()) for w in words), sum(c in "#*$%&|<>" for c in text or ""), dup, len(hit)


def test_quality_measures(spark):
    more = spark.createDataFrame([(20, "a b c a b c\nx | y\n\nx | y\n \nz", "en", "a")], "doc_id long, text string, lang string, source string")
    docs = documents(spark).unionByName(more, allowMissingColumns=True)
    labels = spark.createDataFrame([(1, 1, 0), (3, 0, 0), (None, 1, 0), (4, None, 0)], "doc_id long, quality int, toxic int")
    got = quality.judge(docs, labels)
    want = sorted(((r.doc_id, *brute_quality(r.text)) for r in docs.collect()), key=repr)
    assert sorted(rows(got.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")), key=repr) == want
    kept = quality.keep(docs, labels)
    assert kept.columns == docs.columns and kept.count() == got.where("kept").count()
    assert rows(quality.judge(empty(spark), labels)) == []


def test_cutoffs_hold_their_guarantee():
    assert abs(quality.upper_bound(0, 100, 0.05) - (1 - 0.05**0.01)) < 1e-9
    assert abs(quality.binomial_cdf(3, 10, 0.3) - sum(math.comb(10, i) * 0.3**i * 0.7 ** (10 - i) for i in range(4))) < 1e-12
    rng, alpha, broken = np.random.default_rng(5), 0.05, 0
    for _ in range(200):  # true false-rejection rates rise along the grid
        good = rng.multinomial(800, [0.9, 0.04, 0.03, 0.02, 0.01])
        cutoff, _, _, _ = quality.choose_cutoff([4.0, 3.0, 2.0, 1.0], good, np.array([0, 50, 50, 50, 50]), alpha, 0.05, price=0)
        broken += cutoff is not None and {4.0: 0.01, 3.0: 0.03, 2.0: 0.06, 1.0: 0.10}[cutoff] > alpha
    assert broken <= 20


def test_few_labels_suffice_without_loss(spark):
    # Four strata: 85 good labels are too few, 86 suffice; symbols tell bad from good.
    plan = {"aa": 85, "bb": 86, "cc": 300, "dd": 300}
    made = [(lang, g) for lang, n in plan.items() for g in [1] * n + [0] * 20]
    docs = spark.createDataFrame([(i, " ".join(f"w{k}" for k in range(60)) + ("" if g else " #" * 20), lang) for i, (lang, g) in enumerate(made)], "doc_id long, text string, lang string")
    labels = spark.createDataFrame([(i, g) for i, (_, g) in enumerate(made)], "doc_id long, quality int")
    got = quality.calibrate(quality.measure(docs), labels).collect()
    assert {r.stratum for r in got} == {"bb", "cc", "dd"} and all(r.good_lost == 0 and r.bad_caught == 20 and r.bound <= 0.05 for r in got)
    assert quality.least_labels(4) == 86


def test_joint_loss_holds_its_guarantee():
    # Two rules, each of which alone loses less than alpha on its strictest cutoff, but both together more.
    rng, alpha, broken, used, sizes = np.random.default_rng(6), 0.05, 0, 0, np.array([2, 2])
    failed = np.array([(i, j) for i in range(3) for j in range(3)])
    rates = np.array([0.918, 0.02, 0.02, 0.02, 0.001, 0.0, 0.02, 0.0, 0.001])
    for _ in range(300):
        at, _, _, _ = quality.choose_setting(failed, rng.multinomial(800, rates), np.array([0, 9, 8, 7, 1, 1, 9, 1, 1]), sizes, alpha, 0.05, price=0)
        broken += rates[quality.rejected(failed, at, sizes)].sum() > alpha
        used += bool(at.any())
    assert broken <= 25 and used > 100


def test_mix(spark):
    docs = documents(spark)
    got = mixing.mix(docs)
    want = sorted(((r.doc_id, r.source, len((r.text or "").encode().split())) for r in docs.collect()), key=repr)
    assert sorted(rows(got.select("doc_id", "source", "size")), key=repr) == want
    assert all(r.taken <= 3 * r.size for r in got.collect())
    assert sorted(rows(got), key=repr) == sorted(rows(mixing.mix(docs)), key=repr)
    assert mixing.resample(docs).columns == docs.columns
    assert mixing.resample(docs).count() == got.agg({"copies": "sum"}).first()[0]
    assert rows(mixing.mix(empty(spark))) == []


def test_targets_and_balance():
    got = mixing.targets({"a": 10, "b": 1000, None: 100})
    assert got["a"] == 30 and sum(got.values()) == 1110 and got[None] < got["b"]
    draw, size = random.Random(1), [random.Random(i).randint(1, 900) for i in range(500)]
    prob = mixing.flight([0.3] * 500, size, draw)
    assert abs(sum(prob) - 150) < 1e-6 and abs(sum(p * s for p, s in zip(prob, size, strict=True)) - 0.3 * sum(size)) < 1e-4
    assert sum(0 < p < 1 for p in prob) <= 2
    share = np.mean([mixing.flight([0.3] * 12, list(range(1, 13)), random.Random(i)) for i in range(3000)], axis=0)
    assert np.abs(share - 0.3).max() < 0.05  # inclusion probabilities stay what they were


def test_urls(spark):
    urls = ["http://Example.com/en/x?q", "https://www.example.com/en/", "http://a.net/fr/", "http://net/es/1#z", "nothing", None, "http://b.com", "http://xcom/", "ftp://q://r.net/es/", "http://b.com/"]
    pages = spark.createDataFrame([(i, u, "h", "r") for i, u in enumerate(urls + [urls[0]])], "page_id long, url string, host string, rule string")
    got = {r.page_id: (r.host, r.path, r.rule, r.verdict) for r in urlfilter.judge(pages, urlfilter.rule_table(spark, urlfilter.RULES)).collect()}
    assert got[0] == got[10] == ("example.com", "/en/x", "example.com/en/", "block")
    assert got[1][2:] == ("www.example.com/en/", "allow") and got[2][2:] == ("net/fr/", "block") and got[3][2:] == ("net/es/", "block")
    assert got[4] == got[5] == ("", "", None, "allow") and got[6] == ("b.com", "", None, "allow") and got[7][2] is None and got[9][2] == "com/"
    assert urlfilter.judge(pages.limit(0), urlfilter.rule_table(spark, urlfilter.RULES)).count() == 0


def test_ids_are_the_tokenizers(spark):
    table = word_ids(default_path())
    random.seed(2)
    letters = "aBcÉßÇ'sST.,!|?;<>#…１9 \u0301Σςİªǅ \u00a0\u3000가\n\t"
    for text in ["".join(random.choices(letters, k=random.randint(0, 14))) for _ in range(3000)] + ["<|endoftext|>|.", "don't."]:
        got = np.frombuffer(table.text(text.encode(), 0), "<u4").tolist()
        assert got == [*table.tokenizer.encode(text, add_special_tokens=False).ids, 0], text


def _ids(text, end):
    return [*word_ids(default_path()).tokenizer.encode(text or "", add_special_tokens=False).ids, end]


def test_store_round_trip(spark):
    docs, path = documents(spark), shared_path(spark, "store")
    tokenstore.write_store(docs, path)
    assert tokenstore.check_manifest(spark, path) == tokenstore.check_manifest(spark, path)
    want = sorted((r.doc_id, zlib.crc32(np.array(_ids(r.text, 2), "<u4").tobytes())) for r in docs.where("doc_id is not null").collect())
    sums = tokenstore.read_sums(spark, path).orderBy("start").collect()
    assert sorted((r.doc_id, r.ids_crc32) for r in sums if r.doc_id) == want
    assert [r.start for r in sums] == [sum(x.n_tokens for x in sums[:i]) for i in range(len(sums))]
    whole = sorted((r.doc_id, zlib.crc32(r.ids)) for r in tokenstore.read_documents(spark, path).collect() if r.doc_id)
    assert whole == want
    assert spark.read.parquet(f"{path}/chunks").groupBy("digest").count().where("count > 1").count() == 0


def test_store_of_nothing_and_damage(spark):
    path = shared_path(spark, "store")
    tokenstore.write_store(empty(spark), path)
    assert tokenstore.read_sums(spark, path).count() == 0
    with pytest.raises(ValueError, match="damaged"):
        tokenstore._checked(b"x" * 32, b"\2ab")
    assert tokenstore.crc_join(zlib.crc32(b"abc"), zlib.crc32(b"defgh"), 5) == zlib.crc32(b"abcdefgh")


def test_warc_round_trip(spark):
    html = ["<p>same</p>", "<p>same</p>", None, "", "é" * 10, "<p>same</p>", "x\r\n\r\nWARC/1.1\r\n\r\n", "y" * 300_000]
    pages = spark.createDataFrame([(i, f"http://h/{i}\r\nX: y" if i else None, h, "c") for i, h in enumerate(html)], "page_id long, url string, html string, file string")
    folder = shared_path(spark, "warc")
    index = warc.archive(pages, folder)
    got = {r.page_id: r for r in warc.read_records(index, f"{folder}/members").collect()}
    for i, h in enumerate(html):
        data = (h or "").encode()
        assert (got[i].payload_bytes, got[i].payload_digest) == (len(data), warc.base32_sha1(data))
        last = max(j for j, o in enumerate(html) if (o or "") == (h or ""))
        assert (got[i].record_type, got[i].refers_to) == (("response", None) if i == last else ("revisit", last))
        assert got[i].record_type == "revisit" or bytes(got[i].payload) == data
    least = {r.page_id: r.record_type for r in warc.read_records(warc.archive(pages, f"{folder}/2", 100), f"{folder}/2/members").collect()}
    assert set(least.values()) == {"response"}
    assert warc.archive(pages.limit(0), f"{folder}/3").count() == 0


def test_inflate_takes_several_members():
    import gzip

    data = warc.record(1, "u", b"a" * 100_000, None, False), warc.record(2, "v", b"", 1, True)
    stream = io.BytesIO(gzip.compress(data[0]) + gzip.compress(data[1]))
    assert b"".join(warc.inflate(stream, 100)) == b"".join(data)


def test_licences(spark):
    docs = [(1, "Intro.\nLicensed under the Apache License, Version 2.0.\nmore"), (2, "Released under the MIT License."), (3, "my driving license is old"), (4, None), (5, ""), (6, "This work is licensed under the GNU General Public License, version 3."), (2, "Released under the MIT License."), (7, "plain text of words and more words in a row here")]
    frame = spark.createDataFrame([(i, t, "x") for i, t in docs], "doc_id long, text string, family string")
    got = sorted(((r.doc_id, r.family if r.confirmed else None) for r in license.scan(frame).collect()), key=repr)
    assert got == [(1, "apache"), (2, "mit"), (2, "mit"), (3, None), (4, None), (5, None), (6, "gpl"), (7, None)]
    assert license.scan(frame.limit(0)).count() == 0


def test_notices_without_common_stems(spark):
    docs = [(1, "Released under GPLv3"), (2, "Distributed under the GNU GPL v2 or later"), (3, "BSD-3-Clause"), (4, "Apache-2.0"), (5, "MPL 2.0"), (6, "zebra quagga okapi")]
    got = {r.doc_id: r for r in license.scan(spark.createDataFrame(docs, "doc_id long, text string")).collect()}
    assert {i: got[i].family for i in got} == {1: "gpl", 2: "gpl", 3: "bsd", 4: "apache", 5: "mpl", 6: None}
    assert {i: got[i].n_candidates for i in got} == {1: 1, 2: 1, 3: 1, 4: 1, 5: 1, 6: 0}


def test_packing(spark):
    docs = documents(spark)
    got = packing.pack_documents(docs).collect()
    want = collections.Counter()
    for r in docs.collect():
        ids = _ids(r.text, 0)
        for piece, at in enumerate(range(0, len(ids), 2048)):
            part = ids[at : at + 2048]
            want[r.doc_id, piece, at, len(part), zlib.crc32(np.array(part, "<u4").tobytes())] += 1
    assert collections.Counter((r.doc_id, r.piece, r.start, r.length, r.ids_crc32) for r in got) == want
    by = collections.defaultdict(list)
    for r in got:
        by[r.sequence_id].append((r.offset, r.length))
    for places in by.values():
        places.sort()
        assert [o for o, _ in places] == [sum(n for _, n in places[:i]) for i in range(len(places))] and sum(n for _, n in places) <= 2048
    assert rows(packing.pack_documents(empty(spark))) == []


def test_best_two_fit_is_close_to_the_bound():
    random.seed(4)
    counts = collections.Counter(random.randint(1, 2048) for _ in range(20_000))
    patterns = packing.best_two_fit(dict(counts), 2048)
    used = collections.Counter()
    for held, times in patterns:
        assert sum(held) <= 2048
        for x in held:
            used[x] += times
    assert used == counts
    assert sum(t for _, t in patterns) <= 1.02 * packing.lower_bound(np.array(list(counts.elements())), 2048)


def test_metric_join_is_brute_force(spark, monkeypatch):
    monkeypatch.setattr(metricjoin, "CELL", 20)
    rng = np.random.default_rng(7)
    x = rng.normal(size=(150, 8))
    x[50:110] = x[rng.integers(0, 50, 60)] + rng.normal(size=(60, 8)) * 0.12
    x[110:120] = x[0]
    data = [(i, [float(a) for a in v], int(i % 3 == 0)) for i, v in enumerate(x)]
    data += [(200, None, 0), (201, [0.0] * 8, 0), (202, [float("nan")] * 8, 1), (203, [1.0, None], 0), (204, [1.0] * 8, None), (205, [], 0), (206, [1.0, 1.0], 0)]
    got = {r.vec_id: (r.n_links, r.component_id, r.kept) for r in metricjoin.link(spark.createDataFrame([(*d, 9) for d in data], "vec_id long, embedding array<double>, label int, cell int")).collect()}
    unit = x / np.linalg.norm(x, axis=1, keepdims=True)
    near = (unit @ unit.T >= 0.98) & (np.arange(150)[:, None] % 3 == 0)[:, [0] * 150].__eq__((np.arange(150)[None, :] % 3 == 0)[[0] * 150])
    up = list(range(150))
    for _ in range(150):
        up = [min(up[j] for j in np.flatnonzero(near[i])) for i in range(150)]
    for i in range(150):
        assert got[i] == (near[i].sum() - 1, up[i], up[i] == i)
    for i in range(200, 207):
        assert got[i] == (0, i, True)


def test_ids_do_not_depend_on_the_words_kept():
    few, many = word_ids(default_path(), 10), word_ids(default_path(), tokenstore.KEPT_WORDS)
    text = " ".join(f"Word{i % 37} it's x{i}" for i in range(200)).encode()
    assert few.kept == 10 and many.kept == tokenstore.KEPT_WORDS > word_ids(default_path()).kept
    assert few.text(text, 2) == many.text(text, 2)
