"""Mixtures, and the stages of the pipeline against brute force."""

from collections import Counter

import pytest
from llm_frames import SF, frame, none, odd, prose  # noqa: F401
from pyspark.sql import functions as F

import corpus_pipeline
from joinsize.llm import boilerplate, mixing, near_dup, queries, toxicity

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def targets(sizes, weights=(5, 2, 1), most=3):
    order = sorted(sizes, key=lambda s: (s is None, s or ""))
    w = {s: weights[i % len(weights)] for i, s in enumerate(order)}
    full, total = set(), sum(sizes.values())
    while True:
        rest, weight = total - most * sum(sizes[s] for s in full), sum(w[s] for s in sizes if s not in full)
        t = {s: most * sizes[s] if s in full else w[s] * rest / weight for s in sizes}
        over = {s for s in sizes if s not in full and t[s] > most * sizes[s]}
        if not over:
            return t
        full |= over


def test_mixture(spark):
    rule = mixing.Mixture(block_words=16)
    rows = [(i, prose(30 + i % 50, i), "en", ["a", "b", "c", None][min(3, i % 11)]) for i in range(300)]
    docs = frame(spark, rows, clash=True)
    out = mixing.mix(docs, rule).collect()
    sizes = Counter()
    for r in out:
        sizes[r["source"]] += r["size"]
        assert 0 <= r["taken"] <= 3 * r["size"]
    want, taken = targets(sizes), Counter()
    for r in out:
        assert r["source_size"] == sizes[r["source"]] and r["target"] == pytest.approx(want[r["source"]])
        taken[r["source"]] += r["taken"]
    assert all(abs(taken[s] - want[s]) <= 2 * rule.block_words for s in sizes)
    again = mixing.mix(docs.repartition(7), rule).collect()
    assert sorted(map(tuple, again), key=str) == sorted(map(tuple, out), key=str)
    # As documents: the same words.
    made = mixing.mixture(docs, rule)
    assert made.columns == docs.columns
    words = Counter()
    for r in made.collect():
        words[r["doc_id"]] += len(r["text"].split())
    assert words == Counter({r["doc_id"]: r["taken"] for r in out if r["taken"]})


def test_water_filling(spark):
    sizes = {"a": 10, "b": 100_000, "c": 5000, None: 3, "d": 1}
    df = spark.createDataFrame(list(sizes.items()), "source string, source_size long")
    got = {r["source"]: r["target"] for r in mixing.targets(df).collect()}
    assert got == {s: pytest.approx(t) for s, t in targets(sizes).items()}


def test_draws(spark):
    rule = mixing.Mixture(shard_blocks=64)
    sources = mixing.targets(spark.createDataFrame([("a", 100_000), ("b", 400_000), (None, 9000)], "source string, source_size long"), rule)
    rows = mixing.draw(sources, rule).collect()
    by, numbers = Counter((r["source"], r["block"]) for r in rows), Counter((r["source"], r["draw"]) for r in rows)
    n = {r["source"]: r for r in sources.collect()}
    for s, x in n.items():
        counts = [by[s, b] for b in range(x["n_blocks"])]
        assert sum(counts) == x["draws"] and set(counts) <= {x["rounds"], x["rounds"] + 1}
        assert all(numbers[s, i] == 1 for i in range(x["draws"]))
    # Shards are full but for the last one, and their counts by source are those of the shard table.
    shards, total = Counter(r["shard"] for r in rows), len(rows)
    assert [shards[i] for i in range(total // 64)] == [64] * (total // 64) and sum(shards.values()) == total
    table = {(r["source"], r["shard"]): r["n"] for r in mixing.shard_table(sources, rule).collect()}
    assert table == Counter((r["source"], r["shard"]) for r in rows)
    # They vary as a multinomial draw given the totals does: chi-square of one source's counts within six deviations.
    share, full = n["a"]["draws"] / total, total // 64
    chi = sum((table.get(("a", i), 0) - 64 * share) ** 2 for i in range(full)) / (64 * share * (1 - share) * (1 - 64 / total))
    assert abs(chi - full) < 6 * (2 * full) ** 0.5


def orders(spark, sizes, seeds):
    rows = spark.createDataFrame([(n, s, i) for n in sizes for s in seeds for i in range(n)], "n long, seed long, i long")
    out = {}
    for r in mixing.permuted(rows.withColumn("keys", mixing.keys_of(F.col("seed"))), "i", "n", "keys", "to").collect():
        out.setdefault((r["n"], r["seed"]), {})[r["i"]] = r["to"]
    return {k: [v[i] for i in range(len(v))] for k, v in out.items()}


def test_permutations(spark):
    """Any number of blocks, powers of two and divisors of the prime less one among them."""
    sizes = [1, 2, 3, 7, 11, 14, 16, 18, 31, 64, 151, 256, 331, 1000, 1024, 4096]
    found = orders(spark, sizes, [1, 77, 123_456_789])
    for (n, _), to in found.items():
        assert sorted(to) == list(range(n))
        if n >= 151:
            # Neither neighbours nor order stay: few steps are alike, and about half of all pairs of neighbours rise.
            steps = Counter((b - a) % n for a, b in zip(to, to[1:]))
            assert max(steps.values()) < 0.15 * n and 0.35 * n < sum(a < b for a, b in zip(to, to[1:])) < 0.65 * n
    for n in sizes[-6:]:
        assert len({tuple(found[n, s]) for s in (1, 77, 123_456_789)}) == 3
        assert sum(a == b for a, b in zip(found[n, 1], found[n, 77])) < 12


def test_sources_have_orders_of_their_own(spark):
    rule = mixing.Mixture()
    sources = spark.createDataFrame([(s, 512, 512) for s in ("a", "b", None)], "source string, n_blocks long, draws long")
    to = {}
    for r in mixing.draw(sources, rule).collect():
        to.setdefault(r["source"], {})[r["draw"]] = r["block"]
    assert len({tuple(v[i] for i in range(512)) for v in to.values()}) == 3
    again = mixing.draw(sources, mixing.Mixture(seed=2)).where("source = 'a'").collect()
    assert {r["draw"]: r["block"] for r in again} != to["a"]


def test_too_many_blocks_raise_an_error(spark):
    sources = spark.createDataFrame([("a", mixing.MOST_BLOCKS, 1)], "source string, n_blocks long, draws long")
    with pytest.raises(Exception, match="raise block_words"):
        mixing.draw(sources).groupBy("source", "block").count().collect()
    assert mixing.draw(sources.withColumn("n_blocks", F.lit(mixing.MOST_BLOCKS - 1).cast("long"))).where("block >= 0").count() == 1


def test_many_sources(spark):
    """Running sums over ranges of sources."""
    sizes = {f"host{i:04d}": (i * 7919) % 1000 for i in range(1500)} | {None: 40}
    df = spark.createDataFrame(list(sizes.items()), "source string, source_size long")
    got = {r["source"]: r["target"] for r in mixing.targets(df).collect()}
    assert got == {s: pytest.approx(t) for s, t in targets(sizes).items()}


def test_shards_hold_the_words(spark):
    rule = mixing.Mixture(block_words=16, shard_blocks=8)
    rows = [(i, prose(30 + i % 50, i), "en", ["a", "b", "c", None][min(3, i % 11)]) for i in range(60)]
    docs = frame(spark, rows, clash=True)
    taken = {r["doc_id"]: (r["taken"], r["n_shards"]) for r in mixing.mix(docs, rule).collect()}
    text, got, seen = {r[0]: r[1].split() for r in rows}, Counter(), {}
    for r in mixing.shards(docs, rule).collect():
        assert r["text"].split() == text[r["doc_id"]][r["from_word"] : r["from_word"] + r["words"]]
        got[r["doc_id"]] += r["words"]
        seen.setdefault(r["doc_id"], set()).add(r["shard"])
    assert {i: (got[i], len(seen.get(i, ()))) for i in taken} == taken


def test_mixture_odd_rows(spark, odd, none):
    assert mixing.mix(odd).count() == odd.count() and mixing.mix(none).count() == 0
    assert mixing.mixture(odd).columns == odd.columns and mixing.mixture(none).count() == 0


@pytest.fixture(scope="module")
def stages(spark, tmp_path_factory):
    """Each stage's input and output, written and read again."""
    docs, seen = spark.read.parquet(f"{SF}/documents.parquet"), []
    for name, f in corpus_pipeline.STAGES:
        path = str(tmp_path_factory.mktemp(name) / "out")
        f(spark, docs, SF).write.parquet(path)
        out = spark.read.parquet(path)
        seen.append((name, docs, out))
        docs = out
    return {name: (a, b) for name, a, b in seen}


def test_stages_return_documents(stages):
    for name, (_, out) in stages.items():
        if name != "packing":
            assert out.columns == COLUMNS and out.where("n_chars <> length(text)").count() == 0


def test_toxic_documents_go_and_others_stay(spark, stages):
    before, after = stages["toxicity"]
    model = toxicity.train(before, spark.read.parquet(f"{SF}/labels.parquet"))
    want = {r["doc_id"] for r in before.collect() if model.score(r["text"])[0] < 0.5}
    assert {r["doc_id"] for r in after.collect()} == want


def test_lines_go(stages):
    before, after = stages["line_dedup"]
    rule, pages, holding = boilerplate.Boilerplate(), {}, {}
    rows = before.collect()
    for r in rows:
        pages.setdefault(r["source"], set()).add(r["text"])
        for line in r["text"].split("\n"):
            holding.setdefault((r["source"], line.strip(boilerplate.BLANKS)), set()).add(r["text"])

    def gone(source, line):
        b = line.strip(boilerplate.BLANKS)
        n = len(holding[source, b])
        return b != "" and n >= rule.least_pages and n > rule.ratio * len(pages[source])

    want = {r["doc_id"]: "\n".join(x for x in r["text"].split("\n") if not gone(r["source"], x)) for r in rows}
    assert {r["doc_id"]: r["text"] for r in after.collect()} == want


def test_one_of_each_group_stays(stages):
    from test_near_dup import brute

    before, after = stages["near_dedup"]
    want = brute([(r["doc_id"], r["text"]) for r in before.collect()], 5, 80)
    assert sorted(r["doc_id"] for r in after.collect()) == sorted(i for i, x in want.items() if x[2])


def test_mixture_holds_what_was_drawn(stages):
    before, after = stages["mixing"]
    want = {r["doc_id"]: r["taken"] for r in mixing.mix(before).collect() if r["taken"]}
    got = Counter()
    for r in after.collect():
        got[r["doc_id"]] += len(r["text"].split())
    assert got == Counter(want)


def test_packing_is_whole(spark, stages):
    from tokenizers import Tokenizer

    before, after = stages["packing"]
    tok = Tokenizer.from_file(queries.tokenizer_path())
    want = sum(len(tok.encode(r["text"], add_special_tokens=False).ids) + 1 for r in before.collect())
    assert after.agg(F.sum("length")).collect()[0][0] == want


def test_run_is_the_stages_in_turn(spark, stages):
    rows = corpus_pipeline.run(spark, SF)
    key = lambda df: sorted((r["doc_id"], r["start"], r["length"], r["ids_crc32"]) for r in df.select("doc_id", "start", "length", "ids_crc32").collect())
    assert key(rows) == key(stages["packing"][1])


def test_near_dedup_of_the_pipeline_uses_five_words():
    assert (corpus_pipeline.NEAR.words, corpus_pipeline.NEAR.percent) == (5, 80) and near_dup.NearDup().words == 3
