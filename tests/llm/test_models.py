"""Models, scans and contracts of the training-data operators: brute force, unseen data, time on odd texts, odd tables."""

import itertools
import random
import re
import time
import zlib

import numpy as np
import pyarrow as pa
import pytest

from walkcover.llm import bytescan as bs
from walkcover.llm import langmix, media, personal, pieces, quality, registry, sharding, toxicity, urlfilter
from walkcover.llm.registry import tokenizer_path

from test_llm import brute_base, prose


def took(call):
    began = time.perf_counter()
    call()
    return time.perf_counter() - began


def sliced(texts):
    return next(bs.slices(pa.array(texts)))[2:]


@pytest.fixture(scope="module")
def tables(spark, tmp_path_factory):
    """A small folder of tables: nulls, empty and repeated rows, a long text, and columns whose names clash with the operators' own."""
    home = str(tmp_path_factory.mktemp("tables"))
    rng = random.Random(11)
    texts = [prose(rng, rng.randint(25, 60)) + rng.choice([" villain rascal scoundrel", "", ""]) for _ in range(60)] + [None, "", "é", "a 1 b", prose(rng, 30_000)]
    rows = [(i, t, "en" if i % 2 else "de", "s", len(t or ""), 0.5, "t", 7, "h", 1) for i, t in enumerate(texts)]
    rows += [rows[3], (None, "null id", None, None, None, None, None, None, None, None)]
    spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string, n_chars bigint, score double, token string, fold int, key string, line int").write.parquet(f"{home}/documents.parquet")
    spark.createDataFrame([(i, int(i % 5 > 0), int("villain" in (t or ""))) for i, t in enumerate(texts)], "doc_id bigint, quality int, toxic int").write.parquet(f"{home}/labels.parquet")
    urls = [f"http://{prose(rng, 1)}.shop.com/a/{k}" for k in range(30)] + [f"https://{prose(rng, 1)}.net/es/{k}" for k in range(30)] + [None, "", "no scheme", "http://x.org/es/1", "http://x.org/es/1"]
    spark.createDataFrame([(i, u, "<p>", 1, "g", 0.5) for i, u in enumerate(urls)], "page_id bigint, url string, html string, held int, gram string, score double").write.parquet(f"{home}/pages.parquet")
    return home


CONTRACTS = {
    "op1_packing": "doc_id bigint, start bigint, length bigint, ids_crc32 bigint, doc_tokens bigint, sequence_id bigint, offset bigint",
    "op2_sharding": "doc_id bigint, size bigint, text_crc32 bigint, law string, shard int, slot bigint, grown_shard int",
    "op3_sentencepiece": "doc_id bigint, n_pieces bigint, ids_crc32 bigint, round_trip boolean",
    "op4_toxicity": "doc_id bigint, held_out boolean, score double, predicted int",
    "op5_personal": "doc_id bigint, n_email bigint, n_ip bigint, n_card bigint, n_phone bigint, base_sha256 string, spans string",
    "op6_minhash": "doc_id bigint, n_shingles bigint, component_id bigint, kept boolean",
    "op7_url_filter": "page_id bigint, host string, path string, rule string, verdict string",
    "op8_media": "doc_id bigint, n_bytes bigint, payload_bytes bigint, payload_sha256 string, tail_crc32 bigint, media_bytes bigint, media_sha256 string, feature string, times array<int>, pairs array<int>",
    "op9_language": "doc_id bigint, held_out boolean, lang_pred string, score double",
    "op10_quality": "doc_id bigint, n_words bigint, word_chars bigint, n_symbols bigint, n_dup_lines bigint, n_repeat_words bigint, base_failed boolean, kept boolean",
}


@pytest.mark.parametrize("name", list(CONTRACTS))
def test_registered_query(spark, tables, name):
    """Columns and types of the contract, all rows, equal rows for repeated ones, and no nulls where a value is due."""
    df = registry.queries()[name](spark, tables)
    types = dict(df.dtypes)
    want = dict(c.split(" ") for c in CONTRACTS[name].split(", "))
    assert {c: types.get(c) for c in want} == want
    rows = df.collect()
    table = "pages" if name == "op7_url_filter" else "documents"
    if name != "op1_packing":
        assert len(rows) == spark.read.parquet(f"{tables}/{table}.parquet").count()
    if table == "documents":
        twice = [r.asDict() for r in rows if r["doc_id"] == 3 and r.asDict().get("start", 0) == 0]
        for r in twice:
            for place in ("sequence_id", "offset", "shard", "slot"):
                r.pop(place, None)
        assert len(twice) == 2 and twice[0] == twice[1]
    if "held_out" in types:
        assert all(r["held_out"] == (r["doc_id"] is not None and zlib.crc32(str(r["doc_id"]).encode()) % 4 == 2) for r in rows)
    if "score" in types:
        assert all(0 <= r["score"] <= 1 for r in rows)
    if name == "op4_toxicity":
        assert all(r["predicted"] == int(r["score"] >= 0.3) for r in rows)
    if name == "op9_language":
        by = {r["doc_id"]: r for r in rows}
        assert by[60]["lang_pred"] == by[61]["lang_pred"] == "und" and by[62]["lang_pred"] != "und" and by[62]["score"] < 1


def test_pipeline_on_empty_table(spark, tables, tmp_path):
    import corpus_pipeline

    spark.read.parquet(f"{tables}/documents.parquet").limit(0).write.parquet(f"{tmp_path}/documents.parquet")
    spark.read.parquet(f"{tables}/labels.parquet").write.parquet(f"{tmp_path}/labels.parquet")
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0


def test_pieces_of_odd_rows(spark):
    import sentencepiece

    path = tokenizer_path("piece_bpe_32k.model")
    lib, fst = sentencepiece.SentencePieceProcessor(model_file=path), pieces.transducer(path)
    rng = random.Random(8)
    alphabet = "ab the\nin ▁é日🎉\t\x00.-_<>0x9A"
    texts = ["".join(rng.choice(alphabet) for _ in range(rng.randint(0, 200))) for _ in range(300)] + ["ab" * 200_000, "-" * 3000, "the " * 5000, "é" * 5000]
    assert [g.tolist() for g in fst.encode(texts)] == lib.encode(texts)
    assert took(lambda: fst.encode(["xyz" * 300_000])) < 30
    d = spark.createDataFrame([(None, "null id"), (1, None), (1, "twice"), (1, "twice"), (2, "")], "doc_id bigint, text string")
    got = pieces.encode(d, path, with_ids=True).collect()
    assert len(got) == 5 and all(r["round_trip"] for r in got) and sum(r["doc_id"] is None for r in got) == 1
    assert len({tuple(r["ids"]) for r in got if r["n_pieces"] and r["doc_id"] == 1}) == 1
    assert pieces.encode(d.limit(0), path).count() == 0


def test_neighbours_by_time_equal_simulation():
    fst = pieces.transducer(tokenizer_path("piece_bpe_32k.model"))
    rng = np.random.default_rng(3)
    ids = np.array(list(fst.arcs.values()))
    a, b = rng.choice(ids, 4000), rng.choice(ids, 4000)
    got = fst.side_by_side(a, b)
    assert got.tolist() == [fst._merged(fst.spelled[x] + fst.spelled[y], 1) == [fst.spelled[x], fst.spelled[y]] for x, y in zip(a.tolist(), b.tolist(), strict=True)]
    assert 0 < got.sum() < len(got)


def test_segments_are_linear():
    for values in (np.linspace(3, 2, 20_000), np.linspace(1, 3, 20_000)):
        for gap in (60, 12):
            assert took(lambda v=values, g=gap: toxicity.segments(np.arange(20_000) * g, v, -0.2)) < 0.5


def test_toxic_evidence():
    """Evidence is minus the log of the chance of the greatest segment, and the excess of the others; more evidence never scores less."""
    rate, scale = 1.3, 0.01
    for n, scores in ((400, [9.0, 7.5, 0.3]), (50, [2.0]), (10_000, [0.1, 0.2])):
        found = [(k, k, s) for k, s in enumerate(scores)]
        chance = 1 - np.exp(-scale * n * np.exp(-rate * max(scores)))
        rest = sum(max(rate * s - np.log(max(scale * n, 1)), 0) for s in sorted(scores)[:-1])
        assert toxicity.evidence(found, n, rate, scale) == pytest.approx(-np.log(chance) + rest)
    assert toxicity.evidence([], 0, rate, scale) == 0
    assert (np.diff(toxicity.probability(np.linspace(0, 1e6, 1000), (-3.0, 1.2))) >= 0).all()


def test_toxicity_learns_from_few(spark):
    """Eight toxic documents of seventy teach; a text of a megabyte and hidden words of a stem are scored."""
    rng = random.Random(21)
    bad = ["villain", "scoundrel", "rascal"]
    rows = []
    for i in range(80):
        w = prose(rng, 50).split()
        if i % 9 == 0:
            w[10:10] = rng.sample(bad, 3)
        rows.append((i, " ".join(w)))
    labels = spark.createDataFrame([(i, 1, int(i % 9 == 0)) for i in range(80)], "doc_id bigint, quality int, toxic int")
    rows.append((500, prose(rng, 160_000)))
    d = spark.createDataFrame(rows, "doc_id bigint, text string")
    got = {r["doc_id"]: r["toxic_score"] for r in toxicity.score(d, toxicity.fit(d, labels.where(~toxicity.held_out()))).collect()}
    assert all((got[i] >= 0.3) == (i % 9 == 0) for i in range(80)) and got[500] < 0.3


def test_patterns_equal_the_fixed_ones():
    rng = random.Random(5)
    for alphabet in ("1.2 5", "a.@-_b@", "+1 (2)-.x", "4 -1", "a@b.c+1.2-% é"):
        for _ in range(400):
            t = "".join(rng.choice(alphabet) for _ in range(rng.randint(0, 60)))
            assert personal.pattern_spans(t) == brute_base(t)


@pytest.mark.parametrize("text", ["1" * 10**6, "a" * 10**6 + " @", "x@" * 500_000, "1." * 500_000, "+1 (" * 250_000, "a@b." * 250_000])
def test_patterns_are_linear(text):
    assert took(lambda: personal.pattern_spans(text)) < 5


def test_field_on_unseen_sentences():
    """Precision and recall on sentences that the field was not trained on."""
    rng = random.Random(77)
    field, right, found, there = personal.trained(), 0, 0, 0
    hexes = lambda n: "".join(rng.choice("0123456789abcdef") for _ in range(n))
    for _ in range(400):
        words = [rng.choice([str.lower, str.title, str.upper])(w) + rng.choice(["", "", ",", ".", "!!", "###"]) for w in prose(rng, 14).split()] + [str(rng.randrange(10**4)), "x1.y2@mail3.example.com", "12:30", "2021-05-12"]
        rng.shuffle(words)
        mark = rng.choice(["", "!!", "###", "***", ",", "."])
        secret = rng.choice([f'token = "{hexes(40)}"{mark}', f'TOKEN = "{hexes(40).upper()}"{mark}', f"password={hexes(18)}{mark}", f"key AKIA{''.join(rng.choices('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', k=16))}{mark}"])
        at = rng.randrange(len(words))
        words[at:at] = secret.split()
        target = at + len(secret.split()) - 1
        data, offsets = sliced([" ".join(words)])
        runs = bs.Runs(data, offsets)
        hits = set(np.flatnonzero(field.decode(personal.shapes(runs), runs.first) == 1).tolist())
        right, found, there = right + (target in hits), found + len(hits), there + 1
    assert right / there >= 0.97 and right / found >= 0.97


def test_viterbi_is_the_best_of_all():
    rng = np.random.default_rng(6)
    field = personal.Field(np.zeros((1, 3)), np.zeros((1, 3)), np.zeros((1, 3)), rng.normal(size=(3, 3)))
    scores = rng.normal(size=(6, 5, 3))
    for got, s in zip(field.viterbi(scores), scores, strict=True):
        value = lambda y, s=s: field.transition[0, y[0]] + field.transition[y[-1], 0] + sum(s[t, k] for t, k in enumerate(y)) + sum(field.transition[a, b] for a, b in zip(y, y[1:], strict=False))
        assert tuple(got) == max(itertools.product(range(3), repeat=5), key=value)


def test_mixture_is_plain_em():
    rng = np.random.default_rng(2)
    table = rng.random((3, langmix.CELLS)) + 0.05
    table = (table / table.sum(axis=1, keepdims=True)).astype(np.float32)
    count = np.stack([rng.multinomial(300, table[0]), rng.multinomial(150, table[0]) + rng.multinomial(150, table[2]), np.zeros(langmix.CELLS, dtype=int)]).astype(np.float32)
    free, chosen = langmix.mixture(count, table)

    def em(c, allowed):
        share = np.zeros(3)
        share[allowed] = 1 / len(allowed)
        for _ in range(langmix.STEPS):
            share = share * (table.astype(float) @ (c / (share @ table))) / c.sum()
        return share, float((c * np.log(share @ table)).sum())

    for k in range(2):
        plain = em(count[k].astype(float), [0, 1, 2])[0]
        assert free[k] == pytest.approx(plain, abs=1e-3)
        order = np.argsort(-plain, kind="stable")
        price = 0.5 * np.log(count[k].sum())
        single = [float((count[k] * np.log(table[i])).sum()) for i in range(3)]
        sets = [([int(np.argmax(single))], max(single))] + [(sorted(order[:n].tolist()), em(count[k].astype(float), sorted(order[:n].tolist()))[1] - (n - 1) * price) for n in (2, 3)]
        assert np.flatnonzero(chosen[k] > 0).tolist() == max(sets, key=lambda x: x[1])[0]
    assert np.isfinite(free).all() and free[2] == pytest.approx([1 / 3] * 3)


def test_fingerprints_by_brute_force():
    rng = random.Random(12)
    payloads = [media.padded(t.encode()) for t in ("", "short", prose(rng, 200), "ab" * 700, prose(rng, 20))]
    bins, frames = media.peaks(payloads)
    got = list(media.fingerprints(bins, frames))
    for p, (times, codes) in zip(payloads, got, strict=True):
        x, tops = np.frombuffer(p, dtype=np.uint8).astype(float) - 128, []
        n = max(1, -(-(len(x) - media.FRAME) // media.HOP) + 1)
        x = np.concatenate([x, np.zeros((n - 1) * media.HOP + media.FRAME - len(x))])
        for k in range(n):
            part = x[k * media.HOP : k * media.HOP + media.FRAME]
            size = np.abs(np.fft.rfft((part - part.mean()) * np.hanning(media.FRAME)))
            best = [lo + int(size[lo:hi].argmax()) for lo, hi in zip(media.BAND_EDGES[:-1], media.BAND_EDGES[1:], strict=True)]
            tops.append([b if size[b] > media.PEAK * size.mean() and size[b] > 1e-3 else 0 for b in best])
        want = [(t, (tops[t][b] << 20) | (tops[t + g][b] << 8) | (g << 2) | b) for t in range(n) for g in media.GAPS if t + g < n for b in range(3) if tops[t][b] and tops[t + g][b]]
        assert list(zip(times.tolist(), codes.tolist(), strict=True)) == want


def test_quality_ratio_by_brute_force(spark):
    rng = random.Random(14)
    rows = [(i, prose(rng, 30) if i % 3 else prose(rng, 30).upper()) for i in range(60)]
    d = spark.createDataFrame(rows, "doc_id bigint, text string")
    labels = spark.createDataFrame([(i, int(i % 3 > 0), 0) for i in range(40)], "doc_id bigint, quality int, toxic int")
    model = quality.fit(d, labels)
    raw, trusted = np.zeros(1 << quality.CELL_BITS), np.zeros(1 << quality.CELL_BITS)
    cells = {i: quality.grams(*sliced([t]))[0] for i, t in rows}
    for i, c in cells.items():
        np.add.at(raw, c, 1)
        if i < 40 and i % 3:
            np.add.at(trusted, c, 1)
    prior = (raw + 0.5) / (raw.sum() + 0.5 * len(raw))
    weight = max(1.0, trusted.sum() / 100)
    table = np.log((trusted + weight * prior) / (trusted.sum() + weight)) - np.log(prior)
    got = {r["doc_id"]: r for r in quality.judge(d, model).collect()}
    for i, c in cells.items():
        assert got[i]["ratio_score"] == pytest.approx(table[c].mean(), abs=1e-6)
        assert got[i]["kept"] == (not got[i]["base_failed"] and got[i]["ratio_score"] >= model.threshold)
    assert all(got[i]["kept"] == (i % 3 > 0) for i in range(60) if not got[i]["base_failed"])


def test_quality_counts_every_label(spark):
    """21,000 labelled documents, more than any bounded sample of them held."""
    rng = random.Random(16)
    kinds = [prose(rng, 30).upper(), *(prose(rng, 30) for _ in range(6))]
    n, kept = 21_000, [i % 10 if i % 10 < 7 else 1 for i in range(21_000)]
    d = spark.createDataFrame([(i, kinds[k]) for i, k in enumerate(kept)], "doc_id bigint, text string")
    labels = spark.createDataFrame([(i, int(k > 0), 0) for i, k in enumerate(kept)], "doc_id bigint, quality int, toxic int")
    model = quality.fit(d, labels)
    raw, trusted = np.zeros(1 << quality.CELL_BITS), np.zeros(1 << quality.CELL_BITS)
    for k, text in enumerate(kinds):
        cells = quality.grams(*sliced([text]))[0]
        np.add.at(raw, cells, kept.count(k))
        np.add.at(trusted, cells, kept.count(k) * (k > 0))
    prior = (raw + 0.5) / (raw.sum() + 0.5 * len(raw))
    weight = trusted.sum() / 100
    want = np.log((trusted + weight * prior) / (trusted.sum() + weight)) - np.log(prior)
    assert n == len(kept) and np.abs(model.table - want).max() < 1e-9
    junk, *clean = (model.score(*sliced([t]))[0] for t in kinds)
    assert junk < model.threshold < min(clean)


def test_sharding_by_brute_force(spark):
    rng = random.Random(15)
    rows = [(rng.randrange(10**6), prose(rng, rng.randint(0, 80))) for _ in range(700)]
    rows = list(dict(rows).items())
    got = {r["doc_id"]: r for r in sharding.shard(spark, spark.createDataFrame(rows, "doc_id bigint, text string")).collect()}
    total, before, slots = sum(len(t) + 8 for _, t in rows), 0, [0] * 24
    for i, t in sorted(rows):
        size = len(t) + 8
        shard = min(23, int((2 * before + size) * 24 // (2 * total)))
        assert (got[i]["shard"], got[i]["slot"]) == (shard, slots[shard])
        slots[shard], before = slots[shard] + 1, before + size


def test_url_threshold_is_held_out(spark):
    """Ruled URLs that set the threshold train nothing, and unseen URLs of both kinds are told apart."""
    rng = random.Random(16)
    urls = [f"http://{prose(rng, 1)}.shop.com/buy/{k}" for k in range(150)] + [f"https://www.{prose(rng, 1)}.net/es/libro{k}" for k in range(150)]
    unseen = [f"http://{prose(rng, 1)}.shop.org/buy/{k}" for k in range(30)] + [f"https://www.{prose(rng, 1)}.org/es/libro{k}" for k in range(30)]
    got = {r["page_id"]: r for r in urlfilter.judge(spark, spark.createDataFrame(list(enumerate(urls + unseen)), "page_id bigint, url string")).collect()}
    assert 40 < sum(r["held"] for r in got.values()) < 110 and not any(got[i]["held"] for i in range(300, 360))
    assert sum(got[300 + k]["verdict"] == ("allow" if k < 30 else "block") for k in range(60)) >= 55


def test_power_tables_stay_bounded():
    bs.Runs(*sliced(["ab " * 3_000_000])).words()
    assert len(bs._powers[0]) <= bs.POWERS_KEPT
    assert re.fullmatch("[0-9]+", str(len(bs._powers[0])))


def test_neardup_hubs_lose_nothing(spark, monkeypatch):
    """A group around its greatest id, a chain, and strangers in the same buckets, with chunks of four and no pairwise meeting: the classes are those of brute force."""
    from walkcover.llm import neardup

    from test_llm import brute_components

    rng = random.Random(31)
    base = prose(rng, 60).split()
    rows = [(900, " ".join(base))]
    for i in range(60):
        w = list(base)
        w[rng.randrange(5, 55)] = f"z{i}"
        rows.append((i, " ".join(w)))
    chain = list(base)
    for i in range(40):
        chain[(7 * i) % 60] = f"c{i}"
        rows.append((200 + i, " ".join(chain)))
    d = spark.createDataFrame(rows, "doc_id bigint, text string")
    monkeypatch.setattr(neardup, "CHUNK_ROWS", 4)
    monkeypatch.setattr(neardup, "MEET", 1)
    want = brute_components(rows)[0]
    assert {r["doc_id"]: r["component_id"] for r in neardup.classes(spark, d).collect()} == want and 1 < len(set(want.values())) < len(rows)
