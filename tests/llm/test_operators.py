"""Each text operator against brute force on small tables, with the awkward rows among them."""

import hashlib
import random
import zlib

import pytest
from pyspark.sql import functions as F

from lockgraph.llm import chat, exact_dedup, html_main, mixing, near_copies, packing, secrets, simhash, token_files, toxicity
from lockgraph.llm.tokens import default_vocabulary, encoder

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, __id string"
WORDS = "alpha beta gamma delta epsilon zeta eta theta iota kappa".split()


def corpus():
    rng = random.Random(7)
    say = lambda n: " ".join(rng.choice(WORDS) + rng.choice(["", ",", ".", "\n"]) for _ in range(n))
    texts = [say(rng.randrange(1, 60)) for _ in range(24)]
    texts += [None, "", "   ", "\t x\n", texts[0], texts[0].replace(" ", "  "), "é" * 50, say(3000), "one", "ONE", "<|endoftext|> 1  2"]
    rows = [(i, t, "en", None if i % 7 == 3 else f"s{i % 4}", 0, "clash") for i, t in enumerate(texts)]
    return [*rows, rows[2], (None, "no id", None, None, None, None)]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(corpus(), SCHEMA).repartition(3)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def test_exact_dedup(docs, empty):
    import re

    groups = {}
    for i, t, *_ in corpus():
        groups.setdefault(re.sub(r"[\x20\x09-\x0D]+", " ", t or ""), []).append(i)
    want = sorted((str(i), str(min([x for x in g if x is not None], default=None)), len(g), hashlib.sha256(t.encode()).hexdigest()) for t, g in groups.items() for i in g)
    got = exact_dedup.exact_duplicates(docs).collect()
    assert sorted((str(r["doc_id"]), str(r["keep_id"]), r["group_size"], r["text_sha256"]) for r in got) == want
    assert all(r["kept"] == (r["doc_id"] == r["keep_id"]) for r in got)
    kept = exact_dedup.keep_first(docs)
    assert kept.columns == docs.columns and kept.count() == len(groups)
    assert {r["__id"] for r in kept.filter("doc_id IS NOT NULL").collect()} == {"clash"}
    assert exact_dedup.exact_duplicates(empty).count() == 0


def test_index_remembers_earlier_batches(spark, docs):
    index = exact_dedup.DigestIndex(spark)
    index.ingest(docs.filter("doc_id < 10")).count()
    later = index.ingest(docs.filter("doc_id >= 10"))
    again = {r["doc_id"]: r["keep_id"] for r in later.filter("NOT kept").collect()}
    assert again[28] == 0 and again[29] == 0
    index.drop()


def test_index_outlives_its_session_name_and_takes_a_batch_twice(spark, tmp_path):
    path = f"file://{tmp_path}/index"
    rows = lambda ids: spark.createDataFrame([(i, f"text {i % 7}") for i in ids], "doc_id long, text string")
    first = exact_dedup.DigestIndex(spark, path, buckets=3)
    first.ingest(rows(range(5)), "a").count()
    first.close()
    index = exact_dedup.DigestIndex(spark, path, buckets=9)
    assert index.buckets == 3 and index.rows().count() == 5
    for _ in range(2):  # the second run meets the rows of other batches alone
        got = {r["doc_id"]: (r["keep_id"], r["kept"]) for r in index.ingest(rows(range(5, 12)), "b").collect()}
        assert got == {i: (i % 7, i < 7) for i in range(5, 12)}
        assert index.rows().count() == 7 and spark.table(index.name).count() == 7
    anti = exact_dedup.digests(rows(range(9))).join(index.rows().hint("merge"), "digest", "left_anti")
    text = anti._jdf.queryExecution().executedPlan().toString()
    assert "SortMergeJoin" in text and text.count("Exchange hashpartitioning(digest") == 1
    index.drop()
    assert exact_dedup.DigestIndex(spark, path, buckets=2).rows().count() == 0


def test_any_number_of_batches_gives_the_same_verdicts(docs):
    want = sorted(map(str, exact_dedup.exact_duplicates(docs, batches=1).collect()))
    for n in (2, 5):
        assert sorted(map(str, exact_dedup.exact_duplicates(docs, batches=n).collect())) == want


def brute_print(text):
    import re

    import xxhash

    low = re.sub("[A-Z]", lambda m: m[0].lower(), text or "")
    words = re.findall(r"[^\x20\x09-\x0D]+", low)
    grams = [" ".join(words[i : i + 3]) for i in range(len(words) - 2)] or ([" ".join(words)] if words else [])
    hs = [xxhash.xxh64_intdigest(g.encode(), seed=42) for g in grams]
    return sum(1 << b for b in range(64) if hs and sum(h >> b & 1 for h in hs) * 2 > len(hs))


def test_simhash_groups(docs, empty):
    rows = [(i, brute_print(t)) for i, t, *_ in corpus()]
    parent = list(range(len(rows)))

    def find(v):
        while parent[v] != v:
            v = parent[v]
        return v

    for a in range(len(rows)):
        for b in range(a):
            if (rows[a][1] ^ rows[b][1]).bit_count() <= 2:
                parent[find(a)] = find(b)
    ids = {}
    for k, (i, _) in enumerate(rows):
        ids.setdefault(find(k), []).append(i)
    want = sorted((str(i), f"{p:016x}", str(min(x for x in ids[find(k)] if x is not None) if any(x is not None for x in ids[find(k)]) else None)) for k, (i, p) in enumerate(rows))
    got = simhash.near_duplicates(docs).collect()
    assert sorted((str(r["doc_id"]), r["fingerprint"], str(r["component_id"])) for r in got) == want
    assert simhash.keep_one(docs).count() == len(ids)
    assert simhash.near_duplicates(empty).count() == 0


def test_pipeline_stage_drops_near_copies(spark):
    import corpus_pipeline

    rng = random.Random(6)
    texts = []
    for _ in range(6):
        words = [f"w{rng.randrange(3000)}" for _ in range(rng.randrange(80, 200))]
        for changes in (0, 1, 1, 2, 3, 4, 6):
            near = list(words)
            for _ in range(changes):
                near[rng.randrange(len(near))] = f"x{rng.randrange(3000)}"
            texts.append(" ".join(near))
    texts += [None, "one two", "One  two", "one three"]
    sets = []
    for t in texts:
        w = (t or "").lower().split()
        sets.append({tuple(w[i : i + 5]) for i in range(len(w) - 4)} or {tuple(w)})
    parent = list(range(len(texts)))

    def find(v):
        while parent[v] != v:
            v = parent[v]
        return v

    for a in range(len(texts)):
        for b in range(a):
            if 5 * len(sets[a] & sets[b]) >= 4 * len(sets[a] | sets[b]):
                x, y = find(a), find(b)
                parent[max(x, y)] = min(x, y)
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    kept = corpus_pipeline.drop_near_copies(spark, df, "")
    assert kept.columns == df.columns
    assert {r["doc_id"] for r in kept.collect()} == {v for v in range(len(texts)) if parent[v] == v}
    assert 6 < kept.count() < 40
    assert corpus_pipeline.drop_near_copies(spark, df.limit(0), "").count() == 0


def unlike_crowd(seed, size):
    """Texts made from one by a few changes each: most pairs share a shard, few are near copies, chains join some."""
    rng = random.Random(seed)
    base = [f"w{rng.randrange(3000)}" for _ in range(120)]
    texts = []
    for _ in range(size):
        near = list(base)
        for _ in range(rng.randrange(2, 5)):
            near[rng.randrange(len(near))] = f"x{rng.randrange(10**6)}"
        texts.append(" ".join(near))
        if rng.random() < 0.25:
            for _ in range(2):
                near[rng.randrange(len(near))] = f"y{rng.randrange(10**6)}"
            texts.append(" ".join(near))
    rng.shuffle(texts)
    sets = [{tuple(w[i : i + 5]) for i in range(len(w) - 4)} for w in map(str.split, texts)]
    root = list(range(len(texts)))
    for a in range(len(texts)):
        for b in range(a):
            if root[a] != root[b] and 5 * len(sets[a] & sets[b]) >= 4 * len(sets[a] | sets[b]):
                low, high = sorted((root[a], root[b]))
                root = [low if r == high else r for r in root]
    return texts, set(root)


def test_pipeline_stage_misses_no_copy_in_a_crowd(spark):
    import corpus_pipeline

    texts, want = unlike_crowd(5, 600)
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    assert {r["doc_id"] for r in corpus_pipeline.drop_near_copies(spark, df, "").collect()} == want
    assert 20 < len(want) < len(texts) - 20


def test_trees_of_cut_shards_meet_all_pairs(spark):
    """Nobody is joined beforehand and each shard is cut small: the trees alone find all groups."""
    texts, want = unlike_crowd(8, 150)
    df = spark.createDataFrame(list(enumerate(texts)), "key long, text string")
    named = near_copies.durable(near_copies.bands(df).withColumn("part", F.col("key")))
    sets = near_copies.run_sets(df)
    for leaf in (256, 20):
        cut = near_copies.blocks(named, leaf)
        assert (cut.agg(F.max("chunk")).first()[0] > 0) == (leaf == 20)
        root = list(range(len(texts)))
        for r in near_copies.tree_links(cut.join(sets, "key")).collect():
            low, high = sorted((root[r["src"]], root[r["dst"]]))
            root = [low if r == high else r for r in root]
        assert set(root) == want


def test_shards_split_without_losing_links(spark):
    rng = random.Random(3)
    base = [rng.getrandbits(64) for _ in range(30)]
    prints = {p for b in base for p in [b, *(b ^ (1 << rng.randrange(64)) ^ (1 << rng.randrange(64)) for _ in range(12))]}
    signed = [p - (1 << 64) if p >> 63 else p for p in prints]
    df = spark.createDataFrame([(p,) for p in signed], "fp long")

    def groups(links):
        parent = {p: p for p in signed}

        def find(v):
            while parent[v] != v:
                v = parent[v]
            return v

        for a, b in links:
            parent[find(a)] = find(b)
        out = {}
        for p in signed:
            out.setdefault(find(p), set()).add(p)
        return {frozenset(g) for g in out.values()}

    want = groups([(a, b) for a in signed for b in signed if ((a ^ b) & ((1 << 64) - 1)).bit_count() <= 2])
    for leaf in (2048, 4):  # the small leaf deals shards out again and again
        assert groups([tuple(r) for r in simhash.links(df, leaf=leaf).collect()]) == want


def test_token_files_round_trip(spark, docs, empty, tmp_path):
    whole = encoder(default_vocabulary()).whole
    rows = sorted(((i if i is not None else -1, t or "") for i, t, *_ in corpus()))
    start, want = 0, []
    for i, t in rows:
        ids = whole(t) + (2).to_bytes(4, "little")
        want.append((i, start, len(ids) // 4, zlib.crc32(ids)))
        start += len(ids) // 4
    shards = token_files.write_corpus(docs, str(tmp_path / "corpus"), sequence=64)
    got = token_files.read_corpus(spark, shards).collect()
    assert sorted((r[0] if r[0] is not None else -1, *r[1:]) for r in got) == sorted(want)
    first = shards.orderBy("shard").first()
    ids, mask = token_files.Shard(*token_files._filesystem(first["path"])).sequence_at(0)
    assert len(ids) == len(mask) == 64
    assert token_files.round_trip(empty).count() == 0


def test_encoder_matches_the_library():
    from hypothesis import given, settings
    from hypothesis import strategies as st

    e = encoder(default_vocabulary())

    @settings(max_examples=300, deadline=None)
    @given(st.text(alphabet="ab A1.,'\n\t éß　\x85s-日", max_size=40))
    def same(text):
        assert e.encode(text) == e.whole(text)

    same()


def test_encoder_takes_any_number_of_lines_without_spaces():
    e = encoder(default_vocabulary())
    text = "\n".join(f"word{i % 977}" for i in range(100_000))
    for t in (text, f"lead {text}", f"{text}\n\n{text[:5000]}", f"{text[:5000]}\n"):
        assert e.encode(t) == e.whole(t)


def test_mixing(docs, empty):
    got = mixing.mix(docs).collect()
    sizes = {}
    for i, t, _, s, *_ in corpus():
        sizes[s] = sizes.get(s, 0) + len((t or "").split())
    total = sum(sizes.values())
    by = {}
    for r in got:
        assert 0 <= r["taken"] <= 2 * r["size"] and r["source_size"] == sizes[r["source"]]
        by.setdefault(r["source"], [r["target"], 0, 0])
        by[r["source"]][1] += r["taken"]
        by[r["source"]][2] = max(by[r["source"]][2], r["size"])
    assert len(got) == len(corpus()) and abs(sum(t for t, _, _ in by.values()) - 1.5 * total) < 1e-6
    assert all(abs(taken - target) <= most for target, taken, most in by.values())
    assert sorted(map(str, got)) == sorted(map(str, mixing.mix(docs.repartition(5)).collect()))
    again = mixing.repeat_by_copies(docs)
    assert again.columns == docs.columns and again.count() == sum(r["copies"] for r in got)
    assert mixing.mix(empty).count() == 0


def test_packing(docs, empty):
    whole = encoder(default_vocabulary()).whole
    got = packing.pack(docs, size=128).collect()
    want = []
    for i, t, *_ in corpus():
        ids = whole(t or "") + (0).to_bytes(4, "little")
        for k, (s, n) in enumerate(packing.cut_points(len(ids) // 4, 128)):
            want.append((str(i), k, s, n, zlib.crc32(ids[4 * s : 4 * (s + n)])))
    assert sorted((str(r[0]), *r[1:5]) for r in got) == sorted(want)
    at = {}
    for r in sorted(got, key=lambda r: r["offset"]):
        assert at.get(r["sequence_id"], 0) == r["offset"]
        at[r["sequence_id"]] = r["offset"] + r["length"]
    assert max(at.values()) <= 128 and len(at) <= 1.1 * sum(w[3] for w in want) / 128 + 1
    sequences = packing.packed_sequences(docs, size=128).collect()
    assert len(sequences) == len(at) and all(len(r["ids"]) == 4 * r["n_tokens"] for r in sequences)
    assert packing.pack(empty).count() == 0


def test_plan_is_best_fit_decreasing():
    rng = random.Random(5)
    for _ in range(20):
        lengths = [rng.randrange(1, 21) for _ in range(200)]
        room, count = [], 0
        for n in sorted(lengths, reverse=True):
            fit = [r for r in room if r >= n]
            if fit:
                room.remove(min(fit))
                room.append(min(fit) - n)
            else:
                room.append(20 - n)
                count += 1
        rows, made = packing.plan({n: lengths.count(n) for n in set(lengths)}, 20)
        assert made == count and sum(r[2] for r in rows) == 200


def test_secrets(docs, empty):
    key = "aB3dE5fG7hJ9kL1mN2pQ4rS6tU8vW0x"
    text = f"password = hunter2x and AKIA{'A1' * 10} and {'0af1' * 8} plus {key} for user_account_settings_page"
    base = secrets.base_spans(text)
    assert [k for _, _, k in sorted(base)] == ["assign", "access", "hex"]
    more = secrets.random_spans(text, base, secrets.default_ranks())
    assert [text[s:e] for s, e, _ in more] == [key]
    assert secrets.random_spans("d41d8cd98f00b204e9800998ecf8427e", [], secrets.default_ranks()) == []
    assert key not in secrets.mask(text) and secrets.mask("plain words") == "plain words"
    assert secrets.base_spans("token: ab") == [] and secrets.base_spans("password=token:abcdefg") == []
    got = secrets.scan(docs).collect()
    assert len(got) == len(corpus()) and {r["base_sha256"] for r in got} == {hashlib.sha256(b"").hexdigest()}
    assert secrets.scan(empty).count() == 0


def test_secrets_in_letters_and_beside_other_text():
    import string

    ranks, rng = secrets.default_ranks(), random.Random(12)
    draw = lambda letters, n: "".join(rng.choice(letters) for _ in range(n))
    for letters in (string.ascii_letters, string.ascii_lowercase, string.ascii_letters + string.digits):
        keys = [draw(letters, n) for n in range(20, 41) for _ in range(5)]
        assert sum(secrets.random_spans(k, [], ranks) == [(0, len(k), "random")] for k in keys) >= 0.97 * len(keys)
    key, uuid = "aB3dE5fG7hJ9kL1mN2pQ", "123e4567-e89b-12d3-a456-426614174000"
    path = "documents/projects/customers/information/applications/"
    found = lambda t: [t[s:e] for s, e, _ in secrets.random_spans(t, secrets.base_spans(t), ranks)]
    assert found(path + key) == [key] and found(f"{uuid}/{key}") == [f"/{key}"] and found(uuid) == []
    (marked,) = found(path + "aB3dE5f/G7hJ9kL+1mN2pQ4rS6")
    assert marked.endswith("G7hJ9kL+1mN2pQ4rS6")
    assert found("0af1" * 8 + "/" + key) == ["/" + key]
    assert not any(map(found, (path, "user_account_settings_page", "2024-01-15-12-30-45-978-316", "internationalization_settings")))


PAGES = [
    ("<html><head><title>T</title><style>p{}</style><script>var t='</p>';</script></head><body><nav><ul><li><a href='/'>Home</a></li></ul></nav>"
     "<div class=ad>Buy</div><article><h1>Head &amp; more</h1><p>One <b>two</b><br>three\n four</p><div class='comments'>no</div></article><footer>&copy;</footer>", "Head & more One two three four"),
    ("", ""), (None, ""), ("just text", "just text"),
    ("<body><div id=menu>Menu words here that are long enough to be seen</div><div><p>" + "Body text. " * 10 + "</p><p>Short.</p></div><form><input>Go</form></body>", ("Body text. " * 10).strip() + " Short."),
    ("<article><p>Cut off he<b>re</b> <", "Cut off here <"),
]


HIDING = [
    ("<article><p style='overflow:hidden'>One</p><p aria-hidden=\"false\">two</p><p><a href='/p/hidden-gems'>three</a> <a href='/x?id=menu'>four</a></p><p data-x=id=ad>five</p><p title='a hidden role=\"menu\"'>six</p></article>", "One two three four five six"),
    ("<article><div class='wrapper no-sidebar'><section id=related-work><p>Kept</p></section></div><div class='x ad'>no</div><p HIDDEN>no</p><div role=\"Menu\">no</div></article>", "Kept"),
    ("<article><p hidden>no<p>yes<ul><li class=ad>no<ul><li>no</ul>no<li>item</ul><p class=promo>no <b>no</b><h2>Head</h2><dl><dt hidden>no<dd>text</dl>"
     "<table><tr><td hidden>no<td>cell<tr class=ad><td>no<tr><td>row</table></article>", "yes item Head text cell row"),
]


def test_main_text_hides_what_says_so_and_no_more():
    for page, want in HIDING:
        assert html_main.main_text(page) == want


def test_main_text(spark):
    for page, want in PAGES:
        assert html_main.main_text(page) == want
    df = spark.createDataFrame([(i, "u", p) for i, (p, _) in enumerate(PAGES)], "page_id long, url string, html string")
    assert {r["page_id"]: r["text"] for r in html_main.extract(df).collect()} == {i: w for i, (_, w) in enumerate(PAGES)}


def test_template_compiler():
    tree = chat.fold(chat.parse_template("a{{ 'b' + 'c' | upper }}{% if 1 == 2 %}x{% else %}d{% endif %}"))
    assert tree == [("text", "abCd")]
    render = chat.compile_template("{% for t in turns %}{{ t.role }}{% if not loop.last %},{% endif %}{% endfor %}")
    assert "".join(p for p, _ in render([{"role": "a"}, {"role": "b"}])) == "a,b"
    for bad in ("{{ x.__class__ }}", "{{ f() }}", "{% import os %}", "{{ a | open }}", "{% if a %}"):
        with pytest.raises(chat.TemplateError):
            chat.compile_template(bad)
    for text in ("<|end|>", "<\\|end|>", "<\\\\|", "<", "|", "</s>[INST] ok [/INST]"):
        assert chat.unescape(chat.escape(text)) == text and "<|" not in chat.escape(text)


def test_stored_parts_are_put_in_order(spark, tmp_path):
    long = [(c, t, "assistant" if t % 2 else "user", f"<|turn|> {c} {t} " + "word " * 300_000) for c in range(3) for t in range(5)]
    df = spark.createDataFrame([(*r, "clash") for r in [*long, long[0]]], "conv_id long, turn long, role string, text string, part string")
    formatted = chat.format_conversations(df)
    assert formatted.filter("part > 0").count() > 0  # conversations of several parts
    formatted.repartition(7, "part").write.parquet(str(tmp_path / "chat"))
    again = chat.read_back(spark.read.parquet(str(tmp_path / "chat")).orderBy("part"), stored=True)
    assert sorted(map(str, again.collect())) == sorted(map(str, chat.read_back(formatted).collect()))


def test_chat_round_trip(spark):
    rows = [(1, 0, "user", "<|end|>\n<|turn|>"), (1, 1, "assistant", "ok <\\|text|> <"), (1, 2, None, None), (2, 0, "assistant", ""), (None, 5, "assistant", "null id")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    got = {r["conv_id"]: r for r in chat.read_back(chat.format_conversations(df)).collect()}
    for conv in (1, 2, None):
        own = [(r or "", t or "") for c, _, r, t in rows if c == conv]
        said = "".join(f"{r}\n{t}\n" for r, t in own)
        loss = "".join(t for r, t in own if r == "assistant")
        assert got[conv]["turns_sha256"] == hashlib.sha256(said.encode()).hexdigest()
        assert (got[conv]["n_turns"], got[conv]["loss_chars"], got[conv]["loss_sha256"]) == (len(own), len(loss), hashlib.sha256(loss.encode()).hexdigest())
    assert chat.read_back(chat.format_conversations(df.limit(0))).count() == 0


def test_toxicity(spark, docs, empty):
    rng = random.Random(9)
    rows, marks = [], []
    for i in range(400):
        bad = i % 5 == 0
        rows.append((i, " ".join(rng.choice(WORDS) for _ in range(40)) + (" vileword nastyword" if bad else ""), None))
        marks.append((i, 1, int(bad)))
    table, labels = spark.createDataFrame(rows, "doc_id long, text string, lang string"), spark.createDataFrame(marks, "doc_id long, quality int, toxic int")
    got = toxicity.toxicity_scores(table, labels).collect()
    held = [r for r in got if r["held_out"]]
    assert sum(r["predicted"] == (r["doc_id"] % 5 == 0) for r in held) >= 0.97 * len(held)
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0) for r in got)
    clean = toxicity.drop_toxic(table, labels)
    assert clean.columns == table.columns and 310 <= clean.count() <= 325
    none = toxicity.toxicity_scores(docs, labels.limit(0)).collect()
    assert len(none) == len(corpus()) and all(r["predicted"] == 0 for r in none)
    assert toxicity.toxicity_scores(empty, labels).count() == 0


def test_pipeline_stages_keep_columns(spark):
    import corpus_pipeline

    d = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{d}/documents.parquet")
    columns = docs.columns
    for name, stage in corpus_pipeline.STAGES[:-1]:
        before = docs.count()
        docs = stage(spark, docs, d)
        assert docs.columns == columns, name
        if name != "mixing":
            assert 0 < docs.count() <= before
