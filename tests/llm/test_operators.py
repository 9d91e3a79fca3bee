from __future__ import annotations

import hashlib
import random
import re
import time
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa

from deferview.llm import adaptive_rules, audio_tensors, group_join, length_histogram, piece_dropout, quality_em, secret_forest, source_mix, tag_paths, toxicity_crf
from deferview.llm import textkit as tk

WORD = re.compile(r"[^\x20\x09-\x0D]+")


# 1 quality classifier


def test_quality_on_labels(spark, docs, sf):
    got = {r.doc_id: r for r in quality_em.classify(docs).collect()}
    labels = spark.read.parquet(f"{sf}/labels.parquet").collect()
    right = [got[r.doc_id].kept == (r.quality == 1) for r in labels]
    assert len(got) == docs.count() and np.mean(right) > 0.93


def test_quality_of_odd_rows(odd, none):
    rows = quality_em.classify(odd).collect()
    assert len(rows) == odd.count() and all(0 <= r.score <= 1 for r in rows)
    assert not any(r.kept for r in rows if r.doc_id in (0, 1))
    kept = quality_em.keep_good(odd)
    assert kept.columns == odd.columns and kept.count() == sum(r.kept for r in rows)
    assert quality_em.classify(none).count() == 0 and quality_em.keep_good(none).count() == 0


def test_weak_model_finds_accuracies():
    r = np.random.default_rng(0)
    y = r.random(4000) < 0.8
    v = np.stack([np.where(r.random(4000) < 0.3, 0, np.where((r.random(4000) < a) == y, 1, -1)) for a in (0.99, 0.98, 0.97)], 1)
    kinds, n = np.unique(v, axis=0, return_counts=True)
    m = quality_em.fit_weak_model(kinds, n)
    voted = (v != 0).any(1)
    assert abs(m.good - 0.8) < 0.05 and ((m.posterior(v) > 0.5) == y)[voted].mean() > 0.97


def test_posterior_beats_simple_rules_on_noisy_labellers():
    r = np.random.default_rng(4)
    n, right = 6000, np.array([0.95, 0.9, 0.62, 0.6, 0.58, 0.6, 0.57])
    y = r.random(n) < 0.6
    v = np.stack([np.where(r.random(n) < 0.2, 0, np.where((r.random(n) < a) == y, 1, -1)) for a in right], 1)
    kinds, many = np.unique(v, axis=0, return_counts=True)
    m = quality_em.fit_weak_model(kinds, many)
    by_em, by_majority, by_any = ((x == y).mean() for x in (m.posterior(v) > 0.5, v.sum(1) > 0, ~(v < 0).any(1)))
    assert by_em > by_majority + 0.05 and by_em > by_any + 0.05 and np.abs(m.accuracy - right).max() < 0.04


def test_estimated_accuracies_match_the_labels(spark):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.1/{t}.parquet") for t in ("documents", "labels"))
    told = {r.doc_id: r.quality for r in labels.collect()}
    rows = [r for r in docs.select("doc_id", "text").collect() if told.get(r.doc_id) is not None]
    v = np.concatenate([quality_em.votes(b) for b in tk.blocks(pa.array([r.text for r in rows], pa.large_string()))])
    good = np.array([told[r.doc_id] == 1 for r in rows])
    for j, r in enumerate(quality_em.labeller_report(docs).collect()):
        assert r.labeller == quality_em.LABELLERS[j] and abs(r.accuracy - ((v[:, j] > 0) == good)[v[:, j] != 0].mean()) < 0.03


# 2 toxicity


def chain_by_hand(emit, trans):
    """Marginals of the toxic state by summing over all paths."""
    n, total, out = len(emit), 0.0, np.zeros(len(emit))
    for path in range(2**n):
        s = [(path >> i) & 1 for i in range(n)]
        w = np.exp(sum(trans[a][b] for a, b in zip([0, *s], s, strict=False)) + sum(e for e, x in zip(emit, s, strict=True) if x))
        total += w
        out += w * np.array(s)
    return out / total


def test_marginals_equal_the_sum_over_paths(monkeypatch):
    monkeypatch.setattr(toxicity_crf, "SEGMENT", 3)
    r = np.random.default_rng(1)
    n = [1, 7, 0, 10, 3, 4]
    row = np.repeat(np.arange(len(n)), n)
    t = toxicity_crf.Tokens(row, row, row, len(n), np.zeros((len(row), 4), int))
    emit, trans = r.normal(size=len(row)), r.normal(size=(2, 2))
    p, pairs, _ = toxicity_crf.Chain(t).marginals(emit, trans, pairs=True)
    for i in range(len(n)):
        if n[i]:
            assert np.allclose(p[row == i], chain_by_hand(emit[row == i], trans))
    assert np.isclose(pairs.sum(), len(row)) and np.isclose(pairs[:, 1].sum(), p.sum())


def test_toxic_spans_and_scores(spark, sf):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.01/{t}.parquet") for t in ("documents", "labels"))
    rows = toxicity_crf.detect(docs, labels).collect()
    y = {r.doc_id: r.toxic for r in labels.collect()}
    text = {r.doc_id: r.text for r in docs.select("doc_id", "text").collect()}
    held = [r for r in rows if r.held_out and r.doc_id in y]
    assert np.mean([r.predicted == y[r.doc_id] for r in held]) > 0.93
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0) for r in rows)
    spans = [text[r.doc_id][s.start : s.end] for r in rows for s in r.spans]
    assert spans and Counter(s.lower() for s in spans).most_common(1)[0][1] > 3 and all(re.fullmatch(r"[^\W\d_].*", s, re.S) for s in spans)


def test_toxicity_of_odd_rows(spark, odd, none):
    labels = spark.createDataFrame([(3, 1, 0), (6, 1, 0), (9, 1, 1), (9, 1, 1), (99, 1, 1), (4, None, None)], "doc_id long, quality int, toxic int")
    for lab in (labels, labels.limit(0)):
        rows = toxicity_crf.detect(odd, lab).collect()
        assert len(rows) == odd.count() and all(0 <= r.score <= 1 and r.held_out is not None for r in rows)
    assert toxicity_crf.detect(none, labels).count() == 0


# 3 media


def test_digests_by_hand(odd, none):
    rows = {(r.doc_id, r.n_bytes): r for r in audio_tensors.digests(odd).collect()}
    for doc in odd.collect():
        raw = (doc.text or "").encode()
        payload = raw + bytes(-len(raw) % 64 if raw else 64)
        r = rows[doc.doc_id, len(raw)]
        assert r.payload_bytes == len(payload) and r.payload_sha256 == hashlib.sha256(payload).hexdigest() and r.tail_crc32 == zlib.crc32(payload[-64:])
        media = audio_tensors.pack(payload)
        assert audio_tensors.unpack(media) == payload and (r.media_bytes, r.media_sha256) == (len(media), hashlib.sha256(media).hexdigest())
        mel, spans = audio_tensors.clip_features(np.frombuffer(payload, np.uint8))
        grid = np.rint(mel * 2).astype("<i2")
        assert r.feature.startswith(f"{len(mel)}x{audio_tensors.MELS}:{hashlib.sha256(grid.tobytes()).hexdigest()[:32]}:{len(spans)}@")
    stored = audio_tensors.media_table(odd.where("doc_id = 9")).head()
    table = audio_tensors.tensors_of(stored.tensors)
    assert table.schema.field("tensor").type.shape == [audio_tensors.FRAMES, audio_tensors.MELS]
    assert table.column("start_s")[1].as_py() == table.column("end_s")[0].as_py() and len(table) == -(-stored.n_frames // audio_tensors.FRAMES)
    same = [r.feature for (d, _), r in rows.items() if d in (6, 7)]
    assert same[0] == same[1] and audio_tensors.digests(none).count() == 0


def test_resampling_equals_upsample_filter_decimate():
    x = np.random.default_rng(0).normal(size=83)
    n = np.arange(audio_tensors.UP * audio_tensors.TAPS) - (audio_tensors.UP * audio_tensors.TAPS - 1) / 2
    h = np.sinc(n / audio_tensors.DOWN) * np.hamming(len(n)) * audio_tensors.UP / audio_tensors.DOWN
    up = np.zeros(len(x) * audio_tensors.UP)
    up[:: audio_tensors.UP] = x
    want = np.convolve(up, h)[: len(up)][:: audio_tensors.DOWN]
    got = audio_tensors.resample(x)
    assert np.allclose(got[: len(want)], want)


def test_tone_falls_into_its_band_and_loud_span():
    rate = audio_tensors.RATE
    t = np.arange(rate) / rate
    x = 128 + 100 * np.sin(2 * np.pi * 1000 * t) * ((t > 0.4) & (t < 0.6)) + np.random.default_rng(0).integers(-2, 3, len(t))
    mel, spans = audio_tensors.clip_features(np.clip(x, 0, 255).astype(np.uint8))
    centre = np.argmax(mel[len(mel) // 2])
    bank = audio_tensors.mel_bank()
    assert abs(np.argmax(bank[:, centre]) * rate * audio_tensors.UP / audio_tensors.DOWN / audio_tensors.WIN - 1000) < 120
    a, z = max(spans, key=lambda s: s[1] - s[0])
    assert abs(audio_tensors.frame_seconds(a) - 0.4) < 0.03 and abs(audio_tensors.frame_seconds(z) - 0.6) < 0.03


def test_tensors_have_a_fixed_shape(odd):
    rows = audio_tensors.media_features(odd.where("doc_id IN (1, 6, 9)")).toPandas()
    assert {len(x) for x in rows.tensor} == {audio_tensors.FRAMES * audio_tensors.MELS}
    got = audio_tensors.as_tensor_array(pa.array([list(x) for x in rows.tensor], pa.list_(pa.float32())))
    assert got.type.shape == [audio_tensors.FRAMES, audio_tensors.MELS] and len(got) == len(rows)
    assert (rows.end_s > rows.start_s).all()


# 4 pieces


def test_pieces_at_rate_zero_are_the_models_own(docs):
    import sentencepiece

    sp, v = sentencepiece.SentencePieceProcessor(model_file=piece_dropout.default_model()), piece_dropout.load(piece_dropout.default_model())
    enc = piece_dropout.Encoder(v, 0.0, 1)
    for t in [r.text for r in docs.limit(60).collect()] + ["hello  world", " a", "a\nb\t c", "é文 x", "  ", "x "]:
        assert enc(t).tolist() == sp.encode(t)


def test_dropout_varies_repeats_and_decodes(spark, docs, odd, none):
    a, b, again = (piece_dropout.encode(docs.limit(50), 0.2, s).collect() for s in (1, 2, 1))
    assert all(r.lossless for r in (*a, *b)) and a == again and [r.ids for r in a] != [r.ids for r in b]
    rows = piece_dropout.encode(odd)
    assert all(r.lossless for r in rows.collect()) and rows.count() == odd.count()
    text = {(r.doc_id, r.text) for r in piece_dropout.decode(rows).collect()}
    assert text == {(r.doc_id, r.text or "") for r in odd.collect()}
    assert piece_dropout.encode(none).count() == 0


def test_every_occurrence_is_dropped_on_its_own():
    v = piece_dropout.load(piece_dropout.default_model())
    enc, word = piece_dropout.Encoder(v, 0.3, 1), " segmentation"
    ids = enc(word[1:] + word * 400).tolist()
    ways, at = Counter(), 0
    for k in range(1, len(ids) + 1):
        if b"".join(v.blob[v.start[i] : v.start[i] + v.length[i]].tobytes() for i in ids[at:k]).decode() == word:
            ways[tuple(ids[at:k])] += 1
            at = k
    assert at == len(ids) and ways.total() == 401 and len(ways) > 20
    again = piece_dropout.Encoder(v, 0.3, 1)
    again("other text, " * 50)  # what the cache holds changes nothing
    assert again(word[1:] + word * 400).tolist() == ids


def test_pieces_equal_those_of_each_place(docs, monkeypatch):
    v, r = piece_dropout.load(piece_dropout.default_model()), random.Random(3)
    words = ["the", "quick", "segmentation", "é文x", "a", "probability", "z" * 40, "🙂▁", "\n"]
    texts = [" ".join(r.choices(words, k=200)) for _ in range(3)] + ["", " ", *(d.text for d in docs.limit(40).collect())]
    monkeypatch.setattr(piece_dropout, "BESIDE", 50)
    for rate in (0.0, 0.2, 1.0):
        enc, below = piece_dropout.Encoder(v, rate, 1), int(rate * 2**32)
        flat, n = enc.batch(texts)
        want = []
        for t in texts:
            key = enc.doc_key(t)
            chunks = piece_dropout.CHUNK.findall(" " + t) if t else []
            want.append([i for k, c in enumerate(chunks) for i in piece_dropout.encode_chunk(c, v, below, (key + k * piece_dropout.PLACE) & piece_dropout.M64)])
        assert n.tolist() == [len(w) for w in want] and flat.tolist() == [i for w in want for i in w]
        monkeypatch.setattr(piece_dropout, "CACHE", 100)  # forgotten again and again
        assert [enc(t).tolist() for t in texts] == want


def test_gaps_are_drawn_at_the_rate():
    below = int(0.2 * 2**32)
    keys = np.arange(20000, dtype=np.uint64) * np.uint64(piece_dropout.PLACE)
    for n in (0, 1, 5):
        g = piece_dropout.nth_gap(keys, n, below)
        assert abs(np.mean(g == 0) - 0.2) < 0.01 and abs(np.mean(g >= 3) - 0.8**3) < 0.01
    draw = piece_dropout.gaps(int(keys[7]), below)
    assert [next(draw) for _ in range(9)] == [int(piece_dropout.nth_gap(keys[7:8], n, below)[0]) for n in range(9)]


def test_both_agendas_agree():
    r = random.Random(5)
    v = piece_dropout.load(piece_dropout.default_model())
    for _ in range(300):
        s, key = [piece_dropout.SPACE if c == " " else c for c in "".join(r.choices("abcdetionrsh é", k=r.randint(1, 40)))], r.getrandbits(32)
        assert piece_dropout.merged_short(list(s), v.ranks, 1 << 30, key) == piece_dropout.merged_long(list(s), v.ranks, 1 << 30, key)


# 5 Jaccard join


def brute_components(rows):
    sets = []
    for d, t in rows:
        w = WORD.findall("".join(c.lower() if "A" <= c <= "Z" else c for c in t or ""))
        sets.append((d, {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()))
    up = list(range(len(sets)))

    def root(i):
        while up[i] != i:
            i = up[i]
        return i

    for i in range(len(sets)):
        for j in range(i):
            a, b = sets[i][1], sets[j][1]
            if a and b and 100 * len(a & b) >= 75 * len(a | b):
                up[root(i)] = root(j)
    least = {}
    for i, (d, _) in enumerate(sets):
        if d is not None:
            least[root(i)] = min(least.get(root(i), d), d)
    return sorted(((d, len(s), least.get(root(i), d)) for i, (d, s) in enumerate(sets)), key=str)


def test_join_equals_all_pairs_on_families_of_near_copies(spark, monkeypatch):
    monkeypatch.setattr(group_join, "MEMBERS", 8)
    monkeypatch.setattr(group_join, "ASKERS", 4)
    r = random.Random(2)
    words = [f"w{i}" for i in range(300)]
    rows = []
    for f in range(4):
        base = r.choices(words, k=60 + 40 * f)
        for _ in range(30):
            w = list(base)
            for _ in range(r.randint(0, 5)):
                w[r.randrange(len(w))] = r.choice(words)
            rows.append((len(rows), " ".join(w[: len(w) - r.randint(0, 6)])))
    passage = " ".join(r.choices(words, k=55))
    rows += [(len(rows) + i, passage + " " + " ".join(r.choices(words, k=r.randint(5, 60)))) for i in range(40)]
    r.shuffle(rows)
    got = group_join.jaccard_components(spark.createDataFrame(rows, "doc_id long, text string").repartition(5)).collect()
    assert sorted((tuple(x) for x in got), key=str) == brute_components(rows)


def test_join_equals_all_pairs_on_drifting_chains(spark):
    """Small families, each text a change of the one before: leaders that follow other leaders."""
    r = random.Random(8)
    words = [f"v{i}" for i in range(4000)]
    rows = []
    for _ in range(70):
        w = r.choices(words, k=r.randint(40, 90))
        for _ in range(r.randint(2, 5)):
            rows.append((len(rows), " ".join(w)))
            w = list(w)
            for _ in range(r.randint(1, 2)):
                w[r.randrange(len(w))] = r.choice(words)
            w = w[r.randint(0, 2) :]
    ids = list(range(len(rows)))
    r.shuffle(ids)
    rows = [(i, t) for i, (_, t) in zip(ids, rows, strict=True)]
    got = group_join.jaccard_components(spark.createDataFrame(rows, "doc_id long, text string").repartition(4)).collect()
    assert sorted((tuple(x) for x in got), key=str) == brute_components(rows)


def test_every_link_is_counted(spark, odd, none, monkeypatch):
    monkeypatch.setattr(group_join, "MEMBERS", 8)
    monkeypatch.setattr(group_join, "ASKERS", 4)
    r = random.Random(4)
    words = [f"w{i}" for i in range(300)]
    rows = []
    for f in range(3):
        base = r.choices(words, k=60 + 40 * f)
        for _ in range(25):
            w = list(base)
            for _ in range(r.randint(0, 4)):
                w[r.randrange(len(w))] = r.choice(words)
            rows.append((len(rows), " ".join(w)))
    for _ in range(20):  # chains
        w = r.choices(words, k=50)
        for _ in range(4):
            rows.append((len(rows), " ".join(w)))
            w = [*w[r.randint(0, 3) :], r.choice(words)]
    rows += [(len(rows), rows[3][1]), (len(rows) + 1, rows[3][1].upper())]
    for docs in (spark.createDataFrame(rows, "doc_id long, text string").repartition(5), odd):
        sets = []
        for d in docs.collect():
            w = WORD.findall((d.text or "").lower())
            sets.append((d.doc_id, {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()))
        want = [(d, sum(100 * len(a & b) >= 75 * len(a | b) for j, (_, b) in enumerate(sets) if j != i and a and b)) for i, (d, a) in enumerate(sets)]
        got = group_join.jaccard_links(docs).collect()
        assert sorted(((x.doc_id, x.n_links) for x in got), key=str) == sorted(want, key=str)
    assert group_join.jaccard_links(none).count() == 0


def test_texts_that_share_a_passage_and_do_not_link(spark, monkeypatch):
    """1,000 texts around one passage: loose members of one group; hot tokens in chunks."""
    monkeypatch.setattr(group_join, "HOT", 4)
    r = random.Random(11)
    words = [f"w{i}" for i in range(5000)]
    passage = r.choices(words, k=60)
    rows = []
    for _ in range(1000):
        own = r.choices(words, k=r.randint(18, 40))
        k = r.randint(0, len(own))
        rows.append((len(rows), " ".join(own[:k] + passage + own[k:])))
    rows += [(len(rows) + i, rows[7 * i][1].upper() + " and more") for i in range(40)]
    for a in (1, 2):  # linked through the passage alone
        rows += [(len(rows) + i, " ".join([*passage, *r.choices(words, k=a)])) for i in range(20)]
    got = group_join.jaccard_components(spark.createDataFrame(rows, "doc_id long, text string").repartition(6)).collect()
    assert sorted((tuple(x) for x in got), key=str) == brute_components(rows)


def test_join_of_odd_rows(odd, none):
    got = group_join.jaccard_components(odd).collect()
    assert sorted((tuple(x) for x in got), key=str) == brute_components([(r.doc_id, r.text) for r in odd.collect()])
    one = group_join.one_row_per_class(odd)
    assert one.columns == odd.columns
    assert Counter((r.doc_id, r.text) for r in one.collect()) == {(r.doc_id, r.text): 1 for r in odd.collect() if r.doc_id not in (5, 7, 8)}
    assert group_join.jaccard_components(none).count() == 0


# 6 token counts


def test_histogram_answers_every_limit(spark, docs, odd, none):
    import tiktoken

    pattern, ranks = length_histogram.load_ranks()
    enc = tiktoken.Encoding("given", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})
    n = [len(enc.encode_ordinary(r.text or "")) for r in docs.collect()]
    sums = length_histogram.suffix_sums(length_histogram.histogram(length_histogram.lengths(docs)))
    for r in sums.collect():
        ge = [x for x in n if x >= r.n_tokens]
        assert (r.n_docs, r.docs_ge, r.tokens_ge, r.total_docs, r.total_tokens) == (n.count(r.n_tokens), len(ge), sum(ge), len(n), sum(n))
        assert r.truncated_total == sum(min(x, r.n_tokens) for x in n) and r.docs_le == sum(x <= r.n_tokens for x in n)
    limits = [0, 1, 100, 1000, 10**6]
    assert {r.limit: r.truncated_total for r in length_histogram.truncated_totals(sums, limits).collect()} == {x: sum(min(y, x) for y in n) for x in limits}
    assert length_histogram.quantile(sums, 0.5) == sorted(n)[(len(n) + 1) // 2 - 1]
    assert length_histogram.length_histogram(odd).agg({"n_docs": "sum"}).head()[0] == odd.count()
    assert length_histogram.length_histogram(none).count() == 0


# 7 pages

PAGE = """<html><head><title>T</title><style>p{}</style></head><body><header><h1>Site</h1></header><div class="menu"><ul><li><a href=x>one</a><li>two</ul></div>
<div id="content"><h1>Title</h1><p>Hello, <b>world</b>. More &amp; more.<br>Line<p>Second   para<a href=x>link</a>.<div class="notice">Beware</div><table><tr><td>c1<td>c2<tr><td>c3</table></div>
<div class="comments"><p>Nice post, very long comment text, indeed, it is.</p></div><aside>side</aside><form>in <input></form><footer>foot</footer><script>if (a<b) {}</script></body></html>"""


def test_main_text_by_hand():
    assert tag_paths.main_text(PAGE) == "Title\n\nHello, world. More & more. Line\n\nSecond paralink.\n\nc1\n\nc2\n\nc3"
    assert [tag_paths.main_text(x) for x in ("", "plain < 3", "<p>a<p>b", "<script>x", "<!-- c -->")] == ["", "plain < 3", "a\n\nb", "", ""]
    short = '<body><div class="ad">Buy buy buy, now, please, do it, yes.</div><article><h1>S.</h1><p><b>S.<br></article><footer>x, y, z, and more text here than there.</footer>'
    assert tag_paths.main_text(short) == "S.\n\nS."


def test_marks_of_wrappers_never_empty_a_page():
    body = "<h1>Title</h1><p>Some words, and more of them. They go on, and on.</p><p>A second paragraph, of many words.</p>"
    want = "Title\n\nSome words, and more of them. They go on, and on.\n\nA second paragraph, of many words."
    ad = '<div class="ad">Buy now, please.</div>'
    for a, z in [
        ('<div style="overflow:hidden">', "</div>"), ('<div title="hidden" data-id="share-1">', "</div>"), ('<main class="content no-sidebar">', "</main>"),
        ('<article class="post related">', "</article>"), ('<div class="layout sidebar-left">', "</div>"), ('<div id="modal"><div class="text">', "</div></div>"),
    ]:
        assert tag_paths.main_text(f"<html><body>{a}{body}{z}{ad}</body></html>") == want, a
        assert tag_paths.main_text(f'<html class="menu"><body class="has-sidebar">{ad}{a}{body}{z}</body></html>') == want, a
    assert tag_paths.main_text('<body><div class="ad"><p>Only this, here.</p></div><div class="menu"><p>And this, there.</p></div></body>')
    assert tag_paths.main_text(f"<body><div hidden>Not, shown.</div><div>{body}</div></body>") == want


def renamed(page):
    """The page with tags and class words that say nothing."""
    for tag, name in (("article", "q1"), ("nav", "q2"), ("footer", "q3")):
        page = re.sub(f"<{tag}\\b", f'<div class="{name}"', page).replace(f"</{tag}>", "</div>")
    return page.replace('class="ad"', 'class="q4"')


def test_ratios_choose_the_text(spark, monkeypatch):
    pages = [r.html for r in spark.read.parquet("/root/testdata/sf0.01/pages.parquet").collect()]
    want = [tag_paths.main_text(h) for h in pages]
    same = [tag_paths.main_text(renamed(h)) == w for h, w in zip(pages, want, strict=True)]
    assert np.mean(same) > 0.8  # short texts look like their footers
    monkeypatch.setattr(tag_paths, "ratios", lambda paths: [float(p.blocks > 0) for p in paths])
    assert not any(tag_paths.main_text(h) == w for h, w in zip(pages, want, strict=True))


def test_hostile_pages_are_read_in_linear_time():
    for part in ("<a ", "<", "<div>", "<p class='", '<a b="', "<!--", "<li>", "</div>", "<table><tr><td>", '<a x="1" '):
        began = time.process_time()
        tag_paths.main_text(part * (1_000_000 // len(part)))
        assert time.process_time() - began < 5, part


def test_scanner_by_hand():
    assert list(tag_paths.scan('a<b c="x>y" d=\'>\'>t</b><br/>')) == [("a", "b", ' c="x>y" d=\'>\''), ("t", "/b", ""), ("", "br", "/")]
    assert list(tag_paths.scan("1 < 2 <i>")) == [("1 < 2 ", "i", "")]
    assert list(tag_paths.scan("x<!-- <p> --><![CDATA[a<b]]><!DOCTYPE html>y")) == [("xa&lt;by", "", "")]
    assert list(tag_paths.scan('<a b="c>d')) == [("", "a", ' b="c'), ("d", "", "")]  # the quote is never closed


def test_odd_pages(spark):
    rows = [(1, "u", None), (2, None, ""), (3, "u", PAGE), (3, "u", PAGE), (4, "u", "<div>" * 3000 + "deep. text, here" + "</div>" * 3000), (5, "u", "<p>" + "long text, so long. " * 20000)]
    pages = spark.createDataFrame([(*r, "x", 1) for r in rows], "page_id long, url string, html string, text string, n_chars long")
    got = tag_paths.extract(pages).collect()
    assert len(got) == 6 and all(r.n_chars == len(r.text) for r in got)
    assert {r.page_id: r.n_chars for r in got}[5] == len("long text, so long. ") * 20000 - 1 and [r.text for r in got if r.page_id < 3] == ["", ""]
    assert tag_paths.extract(pages.limit(0)).count() == 0


# 8 secrets


def tree_value(node, v):
    while isinstance(node, dict):
        node = node["yes"] if v[node["f"]] <= node["at"] else node["no"]
    return node


def test_forest_tells_held_out_findings_apart(spark):
    x, y = secret_forest.finding_features(spark, secret_forest.labelled_findings(1200, 99))
    trees = secret_forest.forest(spark)
    p = np.array([np.mean([tree_value(t, v) for t in trees]) for v in x])
    assert ((p >= 0.5) == y).mean() > 0.97


def test_every_finding_equals_a_walk_through_the_trees(spark, docs):
    """Candidates by a regular expression in Python, features of the neighbourhood, then the trees."""
    few = docs.limit(120).cache()
    got = {(r.doc_id, r.start): (r.length, r.digest, r.p, r.secret) for r in secret_forest.findings(few).collect()}
    cands, value = [], r"(?:(?:token|secret|password|passwd|pwd|api_key|apikey|access_key)[\"' ]{0,2}[:=][\"' ]{0,2})"
    for d in few.collect():
        t, at = d.text or "", 0
        key = {m.start(1) for m in re.finditer(rf"(?i){value}(?<=[:=\"' ])(?=([^\s\"'#<>,;]{{8,}}))", t)}
        while at < len(t):
            m = re.compile(r"(?<![A-Za-z0-9_+/=.-])(?=[A-Za-z_+/=.-]*[0-9])[A-Za-z0-9_+/=.-]{16,}").search(t, at)
            k = min((x for x in key if x >= at and (m is None or x <= m.start())), default=None)
            m = re.compile(r"[^\s\"'#<>,;]{8,}").match(t, k) if k is not None else m
            if m is None:
                break
            cands.append((d.doc_id, m.start(), t[max(at, m.start() - 40) : m.start()], m[0], t, m.end()))
            at = m.end()
    nxt = {c[:2]: cands[i + 1][1] if i + 1 < len(cands) and cands[i + 1][0] == c[0] else len(c[4]) for i, c in enumerate(cands)}
    rows = [(left, c, t[end : min(end + 40, nxt[d, s])], 0) for d, s, left, c, t, end in cands]
    x, _ = secret_forest.finding_features(spark, rows)
    trees = secret_forest.forest(spark)
    want = {}
    for (d, s, _, c, _, _), v in zip(cands, x, strict=True):
        p = float(np.mean([tree_value(t, v) for t in trees]))
        want[d, s] = (len(c), secret_forest.digest_of(c), p, p >= secret_forest.SECRET_AT)
    assert got.keys() == want.keys() and len(got) > 5
    assert all(got[k][:2] == want[k][:2] and abs(got[k][2] - want[k][2]) < 1e-9 and got[k][3] == want[k][3] for k in got)


def test_findings_have_true_offsets(docs):
    text = {r.doc_id: r.text for r in docs.select("doc_id", "text").collect()}
    rows = secret_forest.findings(docs).collect()
    assert rows and all(secret_forest.digest_of(text[r.doc_id][r.start : r.start + r.length]) == r.digest for r in rows)
    planted = {(d, m.start(1)) for d, t in text.items() for m in re.finditer(r'(?i)token = "([0-9a-f]{40})"', t)}
    assert planted == {(r.doc_id, r.start) for r in rows if r.secret}


def test_many_findings_of_one_text_cost_in_proportion(spark):
    """20,000 candidates in one text, a third of them secrets: minutes if each looked at all before it."""
    words = [f'token="ghp_{hashlib.sha1(b"%d" % i).hexdigest()[:36]}"' if i % 3 == 0 else f"commit{i:06d}abcdefgh{i % 7}zz" for i in range(20_000)]
    text = " ".join(words)
    df = spark.createDataFrame([(1, text)], "doc_id long, text string")
    began = time.perf_counter()
    rows = secret_forest.findings(df).collect()
    redacted = secret_forest.redact(df).collect()[0].text
    assert time.perf_counter() - began < 60
    starts = np.cumsum([0, *(len(w) + 1 for w in words[:-1])])
    want = {int(s) + (len('token="') if w.startswith("token") else 0) for s, w in zip(starts, words, strict=True)}
    assert {r.start for r in rows} == want and len(rows) == len(words)
    assert all(secret_forest.digest_of(text[r.start : r.start + r.length]) == r.digest for r in rows)
    gone = {r.start for r in rows if r.secret}
    at, out = 0, []
    for r in sorted(rows, key=lambda r: r.start):
        out += [text[at : r.start], "[secret]" if r.start in gone else text[r.start : r.start + r.length]]
        at = r.start + r.length
    assert gone and redacted == "".join(out) + text[at:]


def test_redaction(odd, none):
    out = {r.doc_id: r for r in secret_forest.redact(odd).collect()}
    assert out[11].text == 'token = "[secret]"' and out[11].n_chars == len(out[11].text)
    assert all(out[r.doc_id].text == r.text for r in odd.collect() if r.doc_id != 11)
    assert secret_forest.redact(odd).columns == odd.columns and secret_forest.redact(none).count() == secret_forest.findings(none).count() == 0


# 9 mixing


def test_mix_meets_its_targets(docs, odd, none):
    rows = source_mix.taken_words(docs).collect()
    size, target, took = Counter(), {}, Counter()
    for r in rows:
        size[r.source] += r.size
        target[r.source] = r.target
        took[r.source] += r.taken
        assert 0 <= r.taken <= 2 * r.size
    assert abs(sum(target.values()) - 1.5 * sum(size.values())) < 1e-6 * sum(size.values())
    assert all(target[s] <= 2 * size[s] + 1e-9 and abs(took[s] - target[s]) < 200 for s in size)
    assert sorted(map(str, rows)) == sorted(map(str, source_mix.taken_words(docs).collect()))
    odds = source_mix.taken_words(odd).collect()
    assert len(odds) == odd.count() and all(r.taken <= 2 * r.size for r in odds) and all(r.size == len(WORD.findall(t or "")) for r, t in [(r, None) for r in odds if r.doc_id == 0])
    assert source_mix.taken_words(none).count() == 0 and source_mix.mixed_documents(none).count() == 0
    assert source_mix.mixed_documents(odd).columns == odd.columns


def test_slots_follow_the_golden_ratio(docs):
    """Every full block has the slot of its rank among the points of its source's share."""
    block = 100
    _, tgt, pieces = source_mix.mix(docs, block=block)
    goals = sorted(((r.source, r.target, r.goal) for r in tgt.collect()), key=lambda r: (r[0] is None, r[0]))
    total, upto, cuts = sum(t for _, t, _ in goals), 0.0, []
    for source, t, _ in goals:
        cuts.append((int(2**31 * upto / total), int(2**31 * (upto + t) / total), source))
        upto += t
    points = [(i * source_mix.PHI31) % 2**31 for i in range(-int(-total // block))]
    want = {s: [i for i, p in enumerate(points) if lo <= p < hi] for lo, hi, s in cuts}
    got, words = {}, Counter()
    for r in pieces.collect():
        got[r.source, r.rank] = r.slot
        words[r.source] += r.words
    full = {s: g // block for s, _, g in goals}
    on = [got[s, k] == want[s][k] for s, n in full.items() for k in range(min(n, len(want[s])))]
    assert len(on) > 300 and np.mean(on) > 0.98  # a point at the very edge of a share may fall to either side
    assert words == {s: g for s, _, g in goals} and len(set(got.values())) == len(got)


def test_many_sources_are_ordered_by_ranges(spark):
    rows = [(i, "w " * (i % 7 + 1), f"s{i % 500:03}") for i in range(3000)]
    got = source_mix.targets(source_mix.sizes(spark.createDataFrame(rows, "doc_id long, text string, source string"))).collect()
    assert {r.source: r.weight for r in got} == {f"s{i:03}": (5, 2, 1)[i % 3] for i in range(500)}
    assert abs(sum(r.target for r in got) - 1.5 * sum(r.source_size for r in got)) < 1e-6


def test_tiny_sources_are_mixed_whole_beside_a_hot_one(spark):
    rows = [(i, "w " * 1000, "hot") for i in range(120)] + [(200 + i, "w " * 100, "tiny") for i in range(10)] + [(300 + i, "w " * 1000, None) for i in range(3)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string")
    size, target, took = Counter(), {}, Counter()
    for r in source_mix.taken_words(docs, block=4096).collect():
        size[r.source] += r.size
        target[r.source] = r.target
        took[r.source] += r.taken
        assert r.taken <= 2 * r.size
    assert size == {"hot": 120_000, "tiny": 1000, None: 3000} and took == {s: round(t) for s, t in target.items()}
    assert took["tiny"] == 2000 and took[None] == 6000
    assert {r.source for r in source_mix.mixed_documents(docs.where("doc_id < 300"), block=4096).collect()} == {"hot", "tiny"}
    _, tgt, pieces = source_mix.mix(docs, block=4096)
    by_slot = Counter()
    for r in pieces.collect():
        by_slot[r.slot] += r.words
    assert all(0 < n <= 4096 for n in by_slot.values()) and sum(n < 4096 for n in by_slot.values()) <= tgt.count()


# 10 rules


def measures_by_hand(text):
    w = WORD.findall(text or "")
    win = [tuple(w[i : i + 5]) for i in range(len(w) - 4)]
    c, cover, seen, dup = Counter(win), set(), set(), 0
    for i, x in enumerate(win):
        if c[x] > 1:
            cover.update(range(i, i + 5))
    for line in (text or "").split("\n"):
        if WORD.search(line):
            dup += line in seen
            seen.add(line)
    return len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", text or "")), dup, len(cover)


def fences_by_hand(rows, of):
    """Fence of each rule of a group of (doc) rows, from sorted buckets."""
    out = {}
    for r in adaptive_rules.RULES:
        b = sorted((x >> (k := max(0, x.bit_length() - 7))) << k for x in (getattr(d, r) for d in rows if not d.base_failed and of(d)))
        q1, q3, tail = (b[-(-len(b) * q // 1000) - 1] for q in (250, 750, 995))
        out[r] = q3 + 4 * (q3 - q1) if q3 > q1 else tail
    return out


def test_measures_and_verdicts_by_hand(spark, odd, none):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    for d in (docs, odd.where("doc_id IS NOT NULL").dropDuplicates(["doc_id"])):
        text = {r.doc_id: r.text for r in d.collect()}
        rows = adaptive_rules.adaptive_filter(d).collect()
        assert len(rows) == d.count()
        many, seen = Counter((r.lang, r.source) for r in rows if not r.base_failed), {}
        langs = Counter(r.lang for r in rows if not r.base_failed)
        for r in rows:
            assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == measures_by_hand(text[r.doc_id])
            assert r.base_failed == (r.n_words < 10 or 100 * r.n_repeat_words > 20 * r.n_words)
            if (key := (r.lang, r.source)) not in seen and key in many:
                seen[key] = fences_by_hand(rows, lambda x: (x.lang, x.source) == key if many[key] >= 30 else x.lang == key[0] if langs[key[0]] >= 30 else True)  # noqa: B023
            within = key not in seen or all(getattr(r, k) <= v for k, v in seen[key].items())
            assert r.kept == (not r.base_failed and within)
        if d is docs:
            assert all(len({f[k] for f in seen.values()}) > 3 for k in ("mark_pm", "word_len_pc")) and 0 < sum(not r.kept and not r.base_failed for r in rows) < 0.15 * len(rows)
    assert adaptive_rules.adaptive_filter(none).count() == 0
    rows = adaptive_rules.adaptive_filter(odd).collect()
    assert len(rows) == odd.count()


def test_rules_keep_good_texts(spark):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.1/{t}.parquet") for t in ("documents", "labels"))
    got = adaptive_rules.adaptive_filter(docs).where("NOT base_failed").join(labels, "doc_id").groupBy("quality").agg({"kept": "count_if", "*": "count"}).collect()
    share = {r.quality: r["count_if(kept)"] / r["count(1)"] for r in got}
    assert share[1] > 0.98 and share[0] < 0.05


def test_sketches_merge(docs):
    m = adaptive_rules.with_rules(adaptive_rules.measure(docs))
    whole = {tuple(r)[:5]: r.n for r in adaptive_rules.sketch(m).collect()}
    parts = Counter()
    for half in (m.where("doc_id % 2 = 0"), m.where("doc_id % 2 = 1")):
        for r in adaptive_rules.sketch(half).collect():
            parts[tuple(r)[:5]] += r.n
    assert whole == parts


def test_fixed_cutoffs_would_give_other_verdicts(spark):
    """One text, kept where its group writes like it and rejected where it does not."""
    r = random.Random(1)
    words = "alpha bravo charlie delta echo foxtrot golf hotel india juliet kilo lima".split()
    rows = [(i, " ".join(r.choices(words, k=40)) + "." * r.randint(1, 4), "en", "plain") for i in range(60)]
    rows += [(100 + i, t + " (#1) [#2], " + "-" * r.randint(4, 16), "en", "signs") for i, t, _, _ in rows]
    rows += [(500, rows[70][1], "en", "plain")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")
    got = {r.doc_id: r for r in adaptive_rules.adaptive_filter(docs).collect()}
    assert got[500].mark_pm == got[rows[70][0]].mark_pm and [d for d, r in got.items() if not r.kept] == [500]
    assert got[0].mark_pm_max < got[500].mark_pm <= got[100].mark_pm_max


def test_kernels_by_hand():
    texts = ["", "a b", None, "é  x\n\ny", "", "z" * 50]
    rows = []
    for b in tk.blocks(pa.array(texts), 8):
        s, e, row = tk.spans(b.data, b.offs, ~tk.SPACE[b.data])
        rows += [(b.first + int(r), b.data[i:j].tobytes().decode()) for i, j, r in zip(s, e, row, strict=True)]
    assert rows == [(1, "a"), (1, "b"), (3, "é"), (3, "x"), (3, "y"), (5, "z" * 50)]
