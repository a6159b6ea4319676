import random

from livejoin.llm import decontaminate


def brute(docs, items, limit=0.8):
    """All item-sized windows at all places."""

    def shingles(w, n):
        out = {}
        for k in range(len(w) - n + 1):
            s = tuple(w[k : k + n])
            out[s] = out.get(s, 0) + 1
        return out

    found = {}
    for i, t in docs:
        words = (t or "").lower().split()
        for j, x in items:
            item = (x or "").lower().split()
            n = min(5, len(item))
            if not item:
                continue
            b = shingles(item, n)
            for k in range(len(words) - len(item) + 1):
                a = shingles(words[k : k + len(item)], n)
                both = sum(min(c, b.get(s, 0)) for s, c in a.items())
                all_ = sum(a.values()) + sum(b.values()) - both
                if both / all_ >= limit:
                    found[i, j] = max(found.get((i, j), 0), both / all_)
    return found


def test_equals_brute_force(spark):
    rng = random.Random(3)
    word = lambda: rng.choice("abcdefgh") * rng.randint(1, 3)
    items = [(k, " ".join(word() for _ in range(rng.choice([3, 12, 30, 60, 300])))) for k in range(14)] + [(50, None), (51, "  "), (52, "a b c d e f g h i j k l"), (53, "A b C d e f g h i j k l")]
    docs = [(None, items[3][1]), (900, None), (901, ""), (902, "a b c d e f g h i j k l"), (903, "x " * 20_000)]
    for k in range(60):
        body = [word() for _ in range(rng.randint(0, 80))]
        if k % 2:
            leak = items[rng.randrange(14)][1].split()
            for _ in range(rng.choice([0, 0, 1, 2])):
                leak[rng.randrange(len(leak))] = "changed"
            body[len(body) // 2 : len(body) // 2] = leak
        docs.append((k % 55, " ".join(body)))
    got = decontaminate.contaminated(
        spark.createDataFrame([(i, t, 1) for i, t in docs], "doc_id long, text string, item_id int").repartition(3), spark.createDataFrame([(i, t, 1) for i, t in items], "item_id long, text string, doc_id int")
    ).collect()
    want = brute(docs, items)
    assert {(r.id, r.item): round(r.similarity, 9) for r in got} == {k: round(v, 9) for k, v in want.items()}


def test_empty(spark):
    docs = spark.createDataFrame([(1, "a b c d e f")], "doc_id long, text string")
    items = spark.createDataFrame([(1, "a b c d e f")], "item_id long, text string")
    assert decontaminate.contaminated(docs, items.where("false")).count() == 0
    assert decontaminate.contaminated(docs.where("false"), items).count() == 0
    assert decontaminate.contaminated(docs, items).count() == 1


def test_shortened_and_turned_items(spark):
    """Items without some of their words at both edges of a text, alone, and with their halves exchanged, against windows at all places."""
    rng = random.Random(11)
    words = lambda n: [rng.choice("abcdefghijklmnop") * rng.randint(1, 4) for _ in range(n)]
    items = [(k, words(n)) for k, n in enumerate((25, 40, 60, 90, 150))]
    docs, n = [], 0
    for _, item in items:
        for cut in (1, 2, 3):
            for body in (item[cut:] + words(9), words(9) + item[:-cut], item[cut:], item[:-cut], words(7) + item[cut:] + words(8), item[: len(item) // 2] + item[len(item) // 2 + cut :], words(5) + item[len(item) // 2 :] + item[: len(item) // 2] + words(5)):
                docs.append((n, " ".join(body)))
                n += 1
    items = [(k, " ".join(w)) for k, w in items]
    got = decontaminate.contaminated(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")).collect()
    want = brute(docs, items)
    for i, t in docs:  # a text with fewer words than the item is a window itself
        for j, x in items:
            if (i, j) not in want and len(t.split()) < len(x.split()):
                want |= {(i, j): v for v in brute_whole(t, x)}
    assert {(r.id, r.item): round(r.similarity, 9) for r in got} == {k: round(v, 9) for k, v in want.items()}
    assert len(want) > 80


def brute_whole(text, item, limit=0.8):
    a, b = ({}, {})
    for out, w in ((a, text.lower().split()), (b, item.lower().split())):
        for k in range(len(w) - 4):
            s = tuple(w[k : k + 5])
            out[s] = out.get(s, 0) + 1
    both = sum(min(c, b.get(s, 0)) for s, c in a.items())
    v = both / (sum(a.values()) + sum(b.values()) - both)
    return [v] if v >= limit else []


def test_items_without_or_with_equal_ids(spark):
    words = [f"v{k}" for k in range(60)]
    items = spark.createDataFrame([(None, " ".join(words[:20])), (3, " ".join(words[20:40])), (3, " ".join(words[40:60])), (3, " ".join(words[40:60]))], "item_id long, text string")
    docs = spark.createDataFrame([(1, " ".join(words[:20])), (2, "x y " + " ".join(words[40:60])), (None, " ".join(words[20:40]) + " z")], "doc_id long, text string")
    got = sorted((str(r.id), str(r.item), r.start, r.n_words) for r in decontaminate.contaminated(docs, items).collect())
    assert got == [("1", "None", 0, 20), ("2", "3", 2, 20), ("None", "3", 0, 20)]


def test_wide_counts_give_the_same_fingerprints(spark):
    df = spark.createDataFrame([(1, [f"s{k}" for k in range(200)]), (2, ["a", "a", "b"])], "k long, s array<string>")
    four, one = ({r.k: r.fp for r in decontaminate._with_simhash(df, ["k"], "s", per).collect()} for per in (4, 1))
    assert four == one
