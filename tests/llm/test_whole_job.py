"""Cases that a shortened job would miss."""

import random
import zlib

import numpy as np
from tokenmesh import _tokenizer_assets
from tokenizers import Tokenizer

import corpus_pipeline
from tokenmesh.llm import language, near_duplicates, packing, quality, secrets

MODEL = _tokenizer_assets.path("piece_bpe_32k.model")


def test_near_dedup_stage_links_from_four_fifths_on(spark):
    r = random.Random(5)
    word = lambda: "".join(r.choice("abcdefghij") for _ in range(7))
    rows, want = [], set()
    for k in range(120):
        size = (48, 49, 54)[k % 3]  # one changed word of 48, 49 and 54: similarity 39/49, 40/50, 45/55
        text = [word() for _ in range(size)]
        rows += [(2 * k, " ".join(text)), (2 * k + 1, " ".join([*text[:20], word(), *text[21:]]))]
        want |= {2 * k} | ({2 * k + 1} if size == 48 else set())
    docs = spark.createDataFrame([(i, t, "en", "s", len(t)) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    stage = dict(corpus_pipeline.STAGES)["MinHash near-dedup"]
    assert {row["doc_id"] for row in stage(spark, docs, "").collect()} == want


def test_bands_follow_the_threshold():
    assert [near_duplicates.band_width(s) for s in (0.85, 0.8)] == [6, 5]
    for s in (0.5, 0.7, 0.8, 0.85, 0.9, 0.99):
        w = near_duplicates.band_width(s)
        assert (1 - s**w) ** (near_duplicates.REGISTERS // w) <= near_duplicates.MISSED


def test_models_are_fitted_as_far_as_before(monkeypatch):
    counts = {"▁haus": 5, "▁hausboot": 2, "▁bootshaus": 1}
    lat = language.lattice(MODEL)
    given, four = language.fit(lat, counts), language.fit(lat, counts, rounds=4)
    assert (given == four).all() and not np.allclose(given, language.fit(lat, counts, rounds=2))
    steps, logistic = [], quality.logistic
    monkeypatch.setattr(quality, "logistic", lambda x, y, l2=1e-3, steps_=300, **more: (steps.append(more.get("steps", steps_)), logistic(x, y, l2, steps[-1]))[1])
    rng = np.random.default_rng(3)
    y = np.arange(90) % 2
    quality.combined(quality.fitted((rng.normal(size=(90, 8)) + y[:, None], rng.normal(size=(90, 8))), np.arange(90) // 2 % 3, y, np.full(90, -1)), 0)
    assert min(steps) >= 300


def test_a_few_wrong_labels_do_not_set_the_threshold():
    rng = np.random.default_rng(6)
    y = (rng.random(3000) < 0.85).astype(int)
    views = tuple((rng.normal(size=(3000, 6)) + 2.5 * np.where(y, 1, -1)[:, None] * (np.arange(6) < 1)).astype(np.float32) for _ in range(2))
    label, own = y[:1500].copy(), tuple(v[:1500] for v in views)
    label[np.flatnonzero(label == 0)[:12]] = 1
    model = quality.combined(quality.fitted(own, np.arange(1500) % 3, label, np.full(1500, -1)), 0)
    kept, later = model.score(*views) >= model.threshold, np.arange(3000) >= 1500
    assert kept[later & (y == 1)].mean() > 0.95 and kept[later & (y == 0)].mean() < 0.05


def _two_views(spark, n, labelled, seed):
    """Documents whose words and whose source both hint at the class, independently given it; most words and sources are met in few labelled ones."""
    r = random.Random(seed)
    word = lambda: "".join(r.choice("abcdefghijklmnop") for _ in range(6))
    words, rows, labels = [[word() for _ in range(60)] for _ in range(3)], [], []
    for k in range(n):
        y = int(r.random() < 0.6)
        hint = lambda: r.choice(words[y] if r.random() < 0.35 else words[2])  # noqa: B023, E731
        source = f"s{r.randrange(20) + 20 * (y if r.random() < 0.93 else 1 - y)}"
        rows.append((k, " ".join(hint() for _ in range(12)), "en", source, 80))
        labels.append((k, y))
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long"), spark.createDataFrame(labels[:labelled], "doc_id long, quality int"), dict(labels[labelled:])


def test_views_that_teach_each_other_beat_views_alone(spark):
    docs, labels, later = _two_views(spark, 2500, 120, 1)
    wrong = {}
    for rounds in (0, 5):
        model = quality.train(docs, labels, rounds=rounds)
        rows = docs.where("doc_id >= 120").orderBy("doc_id").collect()
        x, z = np.vstack([quality.text_view(d["text"]) for d in rows]), np.vstack([quality.metadata_view(d["source"], d["lang"], d["n_chars"]) for d in rows])
        y = np.array([later[d["doc_id"]] for d in rows])
        area = lambda s: (s[y == 1][:, None] > s[y == 0][None]).mean()  # noqa: B023, E731
        wrong[rounds] = [1 - area(s) for s in (model.text.odds(x), model.metadata.odds(z), model.score(x, z))]
        assert (model.exchanged > 200) == (rounds > 0)
    assert wrong[5][0] < wrong[0][0] and wrong[5][2] <= min(wrong[0]) + 0.002


def test_exchange_searches_every_document_and_equals_a_plain_search(spark):
    docs, labels, _ = _two_views(spark, 600, 100, 2)
    known = spark.createDataFrame([(r["doc_id"], k % 3, -1, r["quality"]) for k, r in enumerate(labels.orderBy("doc_id").collect())], "doc_id long, fold int, target int, y int")
    now = quality._fit(quality._features(docs, known))
    got = quality._surest(docs.repartition(7), now, set(range(100)), {}, 20)
    many, want = {1: round(20 * now.label.mean()), 0: round(20 * (1 - now.label.mean()))}, []
    rows = docs.where("doc_id >= 100").collect()
    views = np.vstack([quality.text_view(d["text"]) for d in rows]), np.vstack([quality.metadata_view(d["source"], d["lang"], d["n_chars"]) for d in rows])
    for f in range(quality.FOLDS):
        for me in (0, 1):
            for c in (1, 0):
                z = np.round(now.models[f][me].odds(views[me]), 5) * (1 if c else -1)
                sure = sorted((-z[k], rows[k]["doc_id"]) for k in range(len(rows)) if z[k] >= now.gates[f][me][1 - c])
                want += [(i, f, 1 - me, c) for _, i in sure[: many[c]]]
    assert len(got) == len(want) and len(set(got) & set(want)) >= 0.97 * len(want)  # equal but for rounding
    repeated = docs.union(docs.where("doc_id = 1")).union(docs.where("doc_id = 300")).repartition(3)
    assert quality._surest(repeated, now, set(range(100)), {}, 20) == got


def test_views_have_nothing_in_common():
    assert quality.metadata_view.__code__.co_varnames[:3] == ("source", "lang", "n_chars") and quality.metadata_view.__code__.co_argcount == 3
    assert quality.text_view.__code__.co_argcount == 1
    assert not (quality.metadata_view(None, None, None) == quality.metadata_view("None", "None", 0)).all()


def test_best_cut_is_that_of_least_balanced_error():
    assert quality.best_cut(np.array([0.1, 0.2, 0.3, 0.9, 0.05, 0.8]), np.array([0, 0, 0, 1, 1, 1])) == 0.55
    assert quality.best_cut(np.array([0.4, 0.6, 0.1]), np.array([1, 1, 0])) == 0.25


def test_packed_ids_are_those_of_the_tokenizer_as_loaded(spark):
    t = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    r = random.Random(9)
    bits = ["<|endoftext|>", "<|endoftext|", "|>", "<", "hello", " ", "  ", "\n", "don't", "12", "日", "é", " x"]
    texts = ["hello <|endoftext|> world", "<|endoftext|>", "<|endoftext|><|endoftext|>  a", "a  <|endoftext|>", *("".join(r.choice(bits) for _ in range(r.randint(0, 12))) for _ in range(500))]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {row["doc_id"]: (row["length"], row["ids_crc32"]) for row in packing.pieces(docs, _tokenizer_assets.path("byte_bpe_50k.tiktoken")).collect()}
    for k, text in enumerate(texts):
        ids = [*t.encode(text, add_special_tokens=False).ids, packing.END_ID]
        assert got[k] == (len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())), text


def test_long_credentials_are_linked_with_what_stands_behind_them(spark):
    token, ident, url = "aB3dE6gH9jK2mN5pQ8sT1vW4" * 20, "ABCDEFGH12345678", "https://db.example.com/" + "x" * 400
    texts = [f"{token} {ident}", f"{token} {ident} {url}", f"{ident} {token}", f"{token}{' ' * 160}{ident}", f"{token}{' ' * 161}{ident}", f"{ident}{' ' * 161}{token}", token, f"{token} {url}"]
    docs = spark.createDataFrame([(k, t, "en", "s", len(t)) for k, t in enumerate(texts)], "doc_id long, text string, lang string, source string, n_chars long")
    got = {r["doc_id"]: [s.split(":")[0] for s in r["spans"].split(",") if s] for r in secrets.scan(docs).collect()}
    both = ["identifier", "token"]
    assert [sorted(got[k]) for k in range(8)] == [both, ["endpoint", *both], both, both, [], [], [], ["token"]]
    left = {r["doc_id"]: r["text"] for r in secrets.masked(docs).collect()}
    assert left[0] == "[token] [identifier]" and left[4] == texts[4]
