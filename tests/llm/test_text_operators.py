import hashlib
import random
import zlib
from collections import defaultdict
from itertools import pairwise

import numpy as np
from tokenmesh import _tokenizer_assets
import pytest
import sentencepiece
from tokenizers import Tokenizer

from tests.conftest import SF
from tokenmesh.llm import chat, fingerprints, language, packing, piece_codec, quality
from tokenmesh.llm.queries import QUERIES

MODEL = _tokenizer_assets.path("piece_bpe_32k.model")
SP = sentencepiece.SentencePieceProcessor(model_file=MODEL)
ALPHABET = "aebtnsiTH ▁\n\t日é😀<>|0́ "


def some_texts(n, most=40, seed=1):
    r = random.Random(seed)
    return ["".join(r.choice(ALPHABET) for _ in range(r.randint(0, most))) for _ in range(n)]


def documents(spark, sf="0.001"):
    return spark.read.parquet(f"{SF[sf]}/documents.parquet")


def test_pieces_equal_the_library():
    sp, own = SP, piece_codec.PieceCodec(MODEL)
    for t in [*some_texts(3000), "", "    " * 50 + "x", "a" * 3000, "ab" * 2000, "\0a", "<s></s><0x0A>", "antidisestablishmentarianism " * 20]:
        ids = sp.encode(t, add_eos=True)
        assert own.encode(t) == ids and own.decode(ids) == sp.decode(ids)


def test_piece_query(spark):
    sp = SP
    got = {r["doc_id"]: r for r in QUERIES["op2_sentencepiece"](spark, SF["0.001"]).collect()}
    for d in documents(spark).collect():
        ids = sp.encode(d["text"] or "", add_eos=True)
        want = len(ids), hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(sp.decode(ids).encode()).hexdigest()
        assert tuple(got[d["doc_id"]])[1:] == want


def test_chunks_cover_and_shift():
    r = random.Random(3)
    text = " ".join("".join(r.choice("abcdefgh") for _ in range(r.randint(2, 9))) for _ in range(800))
    ends = fingerprints.chunk_ends(np.frombuffer(text.encode(), np.uint8))
    lengths = np.diff([0, *ends])
    assert ends[-1] == len(text) and lengths.max() <= fingerprints.MOST and lengths[:-1].min() >= fingerprints.LEAST
    whole = fingerprints.fingerprint(text)
    assert fingerprints.likeness(whole, fingerprints.fingerprint("shifted by this " + text)) > 0.9
    assert fingerprints.likeness(whole, fingerprints.read(fingerprints.written(whole))) == 1


def test_neighbours_equal_brute_force(spark):
    docs = sorted(((d["doc_id"], d["text"] or "") for d in documents(spark).collect()), reverse=True)
    got = {r["doc_id"]: r for r in QUERIES["op3_fingerprints"](spark, SF["0.001"]).collect()}
    assert len(got) == len(docs)
    for (i, text), (_, after) in pairwise([*docs, docs[0]]):
        half = len(text) // 2
        edited = text[: len(text) - half] + after[:half]
        marks, own = fingerprints.fingerprint(text), fingerprints.fingerprint(edited)
        assert got[i]["n_chars"] == len(text) and got[i]["edited_sha256"] == hashlib.sha256(edited.encode()).hexdigest()
        assert got[i]["fingerprint"] == fingerprints.written(marks) and got[i]["edited_fingerprint"] == fingerprints.written(own)
        assert got[i]["near_edited"] == fingerprints.likeness(marks, own) and got[i]["near_next"] == fingerprints.likeness(marks, fingerprints.fingerprint(after))


def test_chat_round_trip_and_fold(spark):
    for role, text in zip(some_texts(500, 5, 4), [t + random.choice([chat.START, chat.END, "\\", ""]) for t in some_texts(500, 9, 5)], strict=True):
        assert chat.parse(chat.render_turn(role, text) + chat.render_turn("user", "x")) == [(role, text), ("user", "x")]
    log = [("start", 0, "user", "a"), ("delta", 0, None, "b"), ("start", 1, "assistant", None), ("delta", 1, None, "no"), ("start", 2, "user", "later"), ("regenerate", 1, None, None), ("delta", 1, None, "yes"), ("edit", 0, None, "c"), ("delta", 9, None, "?")]
    assert chat.fold(log) == [("user", "c"), ("assistant", "yes")]
    rows = [(7, k, 0, kind, m, role, text) for k, (kind, m, role, text) in enumerate(log)]
    random.Random(1).shuffle(rows)
    events = spark.createDataFrame(rows, "conv_id long, seq long, part int, kind string, message long, role string, text string")
    assert [tuple(r) for r in chat.messages(events).orderBy("position").collect()] == [(7, 0, "user", "c"), (7, 1, "assistant", "yes")]
    turns = chat.rendered(chat.messages(events)).orderBy("position").collect()
    whole = "".join(r["text"] for r in turns)
    assert chat.parse(whole) == [("user", "c"), ("assistant", "yes")]
    assert [r["start"] for r in turns] == [0, len(turns[0]["text"])] and turns[0]["loss_start"] is None
    assert whole[turns[1]["loss_start"] : turns[1]["loss_end"]] == "yes"


def test_chat_output_places_cover_assistant_texts_only(spark):
    said = [(k // 7, k % 7, ["user", "assistant", "system"][k % 3], t + ["", chat.END, "\\<", "😀"][k % 4]) for k, t in enumerate(some_texts(84, 8, 6))]
    said += [(50, 0, None, None), (50, 1, "assistant", None)]
    rows = chat.rendered(spark.createDataFrame(said, "conv_id long, position long, role string, text string")).collect()
    for conv in {s[0] for s in said}:
        own = sorted((r for r in rows if r["conv_id"] == conv), key=lambda r: r["position"])
        whole = "".join(r["text"] for r in own)
        assert chat.parse(whole) == [(s[2] or "user", s[3] or "") for s in said if s[0] == conv]
        learnt = [chat.unescape(whole[r["loss_start"] : r["loss_end"]]) for r in own if r["loss_start"] is not None]
        assert learnt == [s[3] or "" for s in said if s[0] == conv and s[2] == "assistant"]


def test_tokens_equal_the_tokenizers_file():
    t = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    e = packing.encoding(_tokenizer_assets.path("byte_bpe_50k.tiktoken"))
    for text in [*some_texts(3000, 60, 6), "<|endoftext|>", "a <|endoftext|> b", "a" * 5000, " " * 3000, "don't I'll 123 ½ ²³ ٣"]:
        assert e.encode(text, allowed_special="all") == t.encode(text, add_special_tokens=False).ids


def test_packing_is_gapless_and_tight(spark):
    rows = QUERIES["op8_packing"](spark, SF["0.01"]).collect()
    bins = defaultdict(list)
    for r in rows:
        bins[r["sequence_id"]].append((r["offset"], r["length"]))
    for parts in bins.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= 1024
    tokens = sum(r["length"] for r in rows)
    assert len(bins) <= 1.03 * -(-tokens // 1024)
    by = defaultdict(list)
    for r in rows:
        by[r["doc_id"]].append((r["piece"], r["start"], r["length"]))
    for parts in by.values():
        parts.sort()
        assert [p[0] for p in parts] == list(range(len(parts))) and all(a[1] + a[2] == b[1] for a, b in pairwise(parts))
        assert len(parts) == 1 or all(n == 1024 for _, _, n in parts[1:])


@pytest.mark.parametrize("word", ["haus", "maison", "ñandú", "x日y", "abcabc"])
def test_forward_equals_all_segmentations(word):
    lat = language.lattice(MODEL)
    rng = np.random.default_rng(2)
    p = rng.random((lat.size, 2))
    p /= p.sum(axis=0)
    start, end, piece, _, odd = lat.edges([language.MARK + word])
    full = language._with_bytes(p, lat, odd)
    ways = defaultdict(list)
    for s, e, i in zip(start, end, piece, strict=True):
        ways[s].append((e, i))

    def total(at):
        return np.ones(2) if at == len(word) + 1 else sum((full[i] * total(e) for e, i in ways[at]), np.zeros(2))

    assert np.allclose(language.word_scores(lat, p, [word])[0], np.log(total(0)))
    assert np.allclose(language._long_word(lat, p, word), np.log(total(0)))


def test_languages_held_out(spark):
    got = QUERIES["op7_language"](spark, SF["0.01"]).join(spark.read.parquet(f"{SF['0.01']}/documents.parquet").select("doc_id", "lang"), "doc_id").where("held_out").collect()
    assert np.mean([r["lang"] == r["lang_pred"] for r in got]) > 0.98
    assert all(0 <= r["score"] <= 1 for r in got)


def test_quality_held_out(spark):
    docs = spark.read.parquet(f"{SF['0.01']}/documents.parquet")
    labels = spark.read.parquet(f"{SF['0.01']}/labels.parquet")
    model = quality.train(docs, labels.where("doc_id % 2 = 0"))
    assert model.exchanged > 0
    got = quality.score(docs, model).join(labels.where("doc_id % 2 = 1"), "doc_id").collect()
    good, bad = ([r["keep"] for r in got if r["quality"] == q] for q in (1, 0))
    assert np.mean(good) > 0.95 and np.mean(bad) < 0.15


def test_language_sample_is_that_of_smallest_hashes(spark):
    from pyspark.sql import functions as F

    docs = spark.range(4000).select(F.col("id").alias("doc_id"), F.concat(F.lit("w"), F.translate(F.col("id").cast("string"), "0123456789", "abcdefghij")).alias("text"), F.when(F.col("id") % 10 == 0, "de").otherwise("en").alias("lang"))
    # A few ids with very many rows neither crowd the others out nor count more than once.
    docs = docs.union(spark.range(5000).select(F.lit(4001).cast("long"), F.lit("zz"), F.lit("de")))
    rows = docs.where(language.fold() != 2).select("lang", "text", F.xxhash64("doc_id").alias("h")).distinct().collect()
    got = [(r["lang"], r["text"]) for r in language.sampled(docs, 50).collect()]
    for lang in ("de", "en"):
        want = sorted((r for r in rows if r["lang"] == lang), key=lambda r: r["h"])[:50]
        assert sorted(t for x, t in got if x == lang) == sorted(r["text"] for r in want)


def test_predictions_equal_enumeration():
    """Fitting and scoring again with all segmentations written out."""
    lat = language.lattice(MODEL)
    counts = {"de": {"haus": 5, "hausboot": 2, "das": 4}, "fr": {"maison": 5, "la": 6, "dans": 2}}
    pieces = {p: i for i in range(lat.size) for p in [SP.id_to_piece(i)] if not SP.is_control(i) and not SP.is_byte(i) and not SP.is_unknown(i)}

    def ways(w):
        if not w:
            yield ()
        for k in range(1, len(w) + 1):
            if w[:k] in pieces:
                for rest in ways(w[k:]):
                    yield (pieces[w[:k]], *rest)

    p = {}
    for lang, words in counts.items():
        now = np.full(lat.size, 1 / lat.size)
        for _ in range(language.ROUNDS):
            seen = np.full(lat.size, 0.01)
            for w, n in words.items():
                found = [(way, np.prod(now[list(way)])) for way in ways(language.MARK + w)]
                total = sum(q for _, q in found)
                for way, q in found:
                    for i in way:
                        seen[i] += n * q / total
            now = seen / seen.sum()
        p[lang] = now
        assert np.allclose(language.fit(lat, {language.MARK + w: n for w, n in words.items()}), now)
    scorer = language.Scorer(lat, language.Model(("de", "fr"), np.column_stack([p["de"], p["fr"]])))
    for text in ("Das Haus", "la maison", "Boot", "dans", "la"):
        words = language.words_of(text.lower())
        total = np.array([sum(np.log(sum(np.prod(p[lang][list(way)]) for way in ways(language.MARK + w))) for w in words) for lang in ("de", "fr")]) / np.sqrt(len(words))
        odds = np.exp(total - total.max())
        name, sure = scorer.predict([text])
        assert name == [("de", "fr")[int(total.argmax())]] and abs(sure[0] - odds.max() / odds.sum()) < 1e-9


def test_scripts_without_spaces_are_learned_and_unknown_ones_rejected(spark):
    r = random.Random(4)
    letters = {"ja": [chr(c) for c in range(0x3042, 0x3060)], "zh": [chr(c) for c in range(0x4E00, 0x4E40)]}
    rows = [(k, "".join(r.choice(letters[lang]) for _ in range(120)), lang) for k in range(200) for lang in [("ja", "zh")[k % 2]]]
    rows += [(k, " ".join(r.choice("the house and a dog went to his river over this mountain".split()) for _ in range(12)), "en") for k in range(200, 300)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    got = language.identify(docs, language.train(docs, MODEL), MODEL).join(docs.select("doc_id", "lang"), "doc_id").where("held_out").collect()
    assert len(got) > 40 and all(x["lang"] == x["lang_pred"] for x in got)
    english = language.train(docs.where("lang = 'en'"), MODEL)
    assert {x["lang"] for x in language.recognised(docs, english, MODEL).collect()} == {"en"}
    both = language.Model(("en", "xx"), np.column_stack([english.p[:, 0]] * 2))
    assert language.recognised(docs.where("lang = 'en'"), both, MODEL).count() == 100  # ambiguous, but known


def test_gear_hash_and_boundaries_byte_by_byte():
    from tokenmesh.llm.rolling import TABLE32, gear

    r = random.Random(6)
    for n in (0, 1, 15, 16, 17, 40, 41, 300, 3000):
        data = np.frombuffer(bytes(r.choice(b"abc de\xc3\xa9") for _ in range(n)), np.uint8)
        hashes, h = [], 0
        for b in data:
            h = (2 * h + int(TABLE32[b])) % 2**32
            hashes.append(h)
        assert gear(data).tolist() == hashes
        ends, at = [], 0
        while at < n:
            end = at
            while True:
                end += 1
                size = end - at
                mask = int(fingerprints.STRICT if size < fingerprints.NORMAL else fingerprints.LOOSE)
                if end == n or size == fingerprints.MOST or size >= fingerprints.LEAST and hashes[end - 1] & mask == 0:
                    break
            ends.append(end)
            at = end
        assert fingerprints.chunk_ends(data).tolist() == ends


def test_a_full_memory_of_words_changes_nothing(monkeypatch):
    monkeypatch.setattr(piece_codec, "MEMORY_WORDS", 3)
    own, sp = piece_codec.PieceCodec(MODEL), SP
    for t in some_texts(200, 60, 8):
        assert own.encode(t) == sp.encode(t, add_eos=True) and len(own.words) <= 3


def test_packing_query_equals_the_tokenizer(spark):
    t = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    by = defaultdict(list)
    for r in QUERIES["op8_packing"](spark, SF["0.001"]).collect():
        by[r["doc_id"]].append(r)
    for d in documents(spark).collect():
        ids = [*t.encode(d["text"] or "", add_special_tokens=False).ids, 2]
        first = len(ids) % 1024 or min(len(ids), 1024)
        want = [(0, first), *((s, 1024) for s in range(first, len(ids), 1024))]
        got = sorted(by[d["doc_id"]], key=lambda r: r["piece"])
        assert [(r["start"], r["length"]) for r in got] == want
        assert [r["ids_crc32"] for r in got] == [zlib.crc32(np.array(ids[s : s + n], "<u4").tobytes()) for s, n in want]


@pytest.mark.parametrize("bins", [1, 3, 16])
def test_bins_are_those_of_plain_best_fit(bins):
    r = random.Random(bins)
    fit, open_bins = packing.BestFit(50, bins), {}  # number: room
    for k in range(2000):
        n = r.randint(1, 50)
        number, offset = fit.place(n)
        fits = [room for room in open_bins.values() if room >= n]
        if fits:
            assert open_bins[number] == min(fits) and offset == 50 - min(fits)
        else:
            if len(open_bins) == bins:  # one of the fullest has closed
                gone = min(open_bins.values())
                still = {b for stack in fit.open for b in stack}
                closed = [b for b in open_bins if b not in still and b != number]
                assert len(closed) == 1 and open_bins.pop(closed[0]) == gone
            assert number not in open_bins and offset == 0
            open_bins[number] = 50
        open_bins[number] -= n
        if not open_bins[number]:
            del open_bins[number]


def test_chat_log_holds_edits_and_regenerations(spark):
    said = [(k // 5, k % 5, ["user", "assistant", "system", "assistant", "user"][k % 5], t) for k, t in enumerate(some_texts(60, 12, 7))] + [(-1, 0, "user", "real"), (-1, 1, "assistant", "")]
    turns = spark.createDataFrame(said, "conv_id long, turn long, role string, text string")
    log = chat.log_of(turns.withColumnRenamed("turn", "seq").withColumn("message", chat.F.col("seq")))
    kinds = {r["kind"]: r["count"] for r in log.groupBy("kind").count().collect()}
    assert kinds["edit"] == sum(s[2] == "user" for s in said) and kinds["regenerate"] == sum(s[2] == "assistant" for s in said)
    final = chat.messages(log).collect()  # the fold for logs of any order agrees with the stream of closed messages
    assert sorted((r["conv_id"], r["position"], r["role"], r["text"]) for r in final) == sorted(said)
    got = {(r["conv_id"], r["n_turns"], r["turns_sha256"]) for r in chat.formatted(turns.withColumn("added", chat.F.lit(False)).unionByName(chat.hostile(spark))).collect()}
    for conv in {s[0] for s in said}:
        own = [s for s in said if s[0] == conv]
        assert (conv, len(own), hashlib.sha256("".join(f"{r}\n{t}\n" for _, _, r, t in own).encode()).hexdigest()) in got
    assert sum(g[0] == -1 for g in got) == 2
