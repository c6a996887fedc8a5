import random

import pytest

from tagscope.llm import decontaminate, line_dedup, near_dedup, quality_rules

COLUMNS = "doc_id long, text string, lang string, last string"


def brute_classes(rows, width, percent):
    sets = {}
    for doc, text in rows:
        words = (text or "").encode().lower().split()
        n = min(width, len(words))
        sets[doc] = {tuple(words[i : i + n]) for i in range(len(words) - n + 1)} if words else set()
    root = {d: d for d in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    ids = sorted(sets)
    for i, a in enumerate(ids):
        for b in ids[i + 1 :]:
            common = len(sets[a] & sets[b])
            if common and 100 * common >= percent * len(sets[a] | sets[b]):
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    return {d: (len(sets[d]), find(d)) for d in ids}


def copies(seed=3):
    rng = random.Random(seed)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(rng.randint(1, 4)))
    rows, n = [], 0
    for _ in range(25):
        base = [word() for _ in range(rng.randint(3, 120))]
        for _ in range(rng.choice((1, 2, 3, 12))):
            own = list(base)
            for _ in range(rng.randint(0, 3)):
                own[rng.randrange(len(own))] = word()
            rows.append((n, " ".join(own)))
            n += 1
    return rows + [(n, ""), (n + 1, None), (n + 2, " \n "), (n + 3, "One"), (n + 4, "one"), (n + 5, "one two"), (n + 6, "ONE\ttwo")]


@pytest.mark.parametrize("width", [2, 5])
def test_near_duplicates_against_brute_force(spark, width):
    rows = copies()
    docs = spark.createDataFrame([(i, t, "en", "x") for i, t in rows], COLUMNS)
    found = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in near_dedup.near_duplicates(docs, near_dedup.NearDedup(shingle=width)).collect()}
    assert found == brute_classes(rows, width, 80)


def test_near_duplicates_odd_rows(spark):
    docs = spark.createDataFrame([(1, "a b c", "x", "y"), (1, "a b c", "x", "y"), (2, "q r s t", "x", "y"), (1, "q r s t", "x", "y"), (None, "a b c", "x", "y"), (9, None, None, None)], COLUMNS)
    rows = sorted(((r["doc_id"], r["n_shingles"], r["component_id"], r["kept"]) for r in near_dedup.near_duplicates(docs, near_dedup.NearDedup(shingle=2)).collect()), key=repr)
    assert rows == sorted([(1, 2, 1, True), (1, 2, 1, True), (1, 3, 1, True), (2, 3, 1, False), (None, 2, None, True), (9, 0, 9, True)], key=repr)
    assert near_dedup.near_duplicates(docs.where("false")).count() == 0
    assert near_dedup.drop_near_duplicates(docs).columns == docs.columns


def test_match_threshold():
    config = near_dedup.NearDedup()
    assert 2 <= config.min_match < config.coords * 0.8**config.hashes


def brute_lines(rows):
    places, seen = {}, {}
    for doc, text in sorted((r for r in rows if r[1] is not None), key=lambda r: r[0]):
        lines = text.split("\n")
        own = [i for i, x in enumerate(lines) if x.split()]
        for a, b, c in zip(own, own[1:], own[2:]):
            key = (lines[a], lines[b], lines[c])
            if key in seen:
                places.setdefault(doc, set()).update(range(a, c + 1))
            seen.setdefault(key, (doc, a))
    return {doc: text if doc not in places else "\n".join(x for i, x in enumerate(text.split("\n")) if i not in places[doc]) for doc, text in rows}


def test_line_dedup_against_brute_force(spark):
    rng = random.Random(5)
    rows = [(i, "\n".join(rng.choice(["a", "b c", "d", "", " ", "e f g"]) for _ in range(rng.randint(0, 14)))) for i in range(60)] + [(60, None), (61, ""), (62, "a\na\na\na\na\na")]
    docs = spark.createDataFrame([(i, t, "en", "x") for i, t in rows], COLUMNS)
    out = line_dedup.line_dedup(docs)
    assert out.columns == docs.columns
    assert {r["doc_id"]: r["text"] for r in out.collect()} == brute_lines(rows)


def test_line_dedup_odd_rows(spark):
    docs = spark.createDataFrame([(2, "a\nb\nc"), (1, "x\na\nb\nc"), (1, "x\na\nb\nc"), (None, "a\nb\nc"), (None, None)], "doc_id long, text string")
    out = sorted(((r["doc_id"], r["text"]) for r in line_dedup.line_dedup(docs).collect()), key=repr)
    assert out == sorted([(2, ""), (1, "x\na\nb\nc"), (1, "x\na\nb\nc"), (None, ""), (None, None)], key=repr)
    assert line_dedup.line_dedup(docs.where("false")).count() == 0


def plain_statistics(text):
    import re

    words = re.findall(r"[^\x20\x09-\x0D]+", text or "")
    lines = [x for x in (text or "").split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
    grams = [tuple(words[i : i + 5]) for i in range(len(words) - 4)]
    covered = {k for i, g in enumerate(grams) if grams.count(g) > 1 for k in range(i, i + 5)}
    return (len(words), sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", text or "")), len(lines) - len(set(lines)), len(covered))


def test_statistics_against_plain_python(spark):
    rng = random.Random(2)
    texts = [None, "", "   ", "a", "é ü\n\n#x|y", "a b c d e a b c d e", "x " * 40, "a b c d e f a b c d e g\na b\na b"]
    texts += [" ".join(rng.choice("ab") for _ in range(rng.randint(1, 60))) + rng.choice(["", "\n", "\t$"]) for _ in range(60)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    out = quality_rules.judge(docs, []).select("_row.doc_id", *quality_rules.BASE, "base_failed", "kept").collect()
    for r in out:
        want = plain_statistics(texts[r["doc_id"]])
        assert tuple(r[c] for c in quality_rules.BASE) == want
        assert r["base_failed"] == (want[0] < 10 or 100 * want[4] > 20 * want[0]) and r["kept"] == (not r["base_failed"])


def test_learned_list_on_given_labels(spark):
    sf = "/root/testdata/sf0.01"
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    rules = quality_rules.learn_from_labels(docs.where("doc_id % 2 = 0"), labels)
    assert rules
    told = quality_rules.judge(docs.where("doc_id % 2 = 1"), rules).select("_row.doc_id", "kept", "base_failed").join(labels, "doc_id").collect()
    good, bad = [r for r in told if r["quality"] == 1 and not r["base_failed"]], [r for r in told if r["quality"] == 0]
    assert sum(r["kept"] for r in good) >= 0.97 * len(good)
    assert sum(not r["kept"] for r in bad) >= 0.85 * len(bad)


def test_rules_odd_rows(spark):
    docs = spark.createDataFrame([(1, "a b", "r1"), (None, None, None), (1, "w " * 4, "r2")], "doc_id long, text string, rule string")
    assert quality_rules.keep_good(docs, []).columns == docs.columns
    labels = spark.createDataFrame([(None, 1), (1, None), (5, 0)], "doc_id long, quality int")
    assert quality_rules.learn_from_labels(docs, labels) == []
    assert quality_rules.judge(docs.where("false"), []).count() == 0


ITEM = "Maria buys 12 apples for 3 dollars each and sells 5 of them to Peter for 4 dollars. How much does Maria have left today?"


def test_decontamination(spark):
    other = ITEM.replace("Maria", "Sofia").replace("12", "17").replace("Peter", "Ahmed")
    crossed = "so then Sofia buys 17 apples for 3 dollars each and sells 5 of them to Ahmed while the weather stays fine over all of the hills"
    rows = [(1, "Well. " + ITEM), (2, other), (3, "nothing of that kind is in this text at all, only plain words"), (4, None), (5, ""), (None, ITEM), (6, crossed)]
    docs = spark.createDataFrame([(*r, "x") for r in rows], "doc_id long, text string, key string")
    items = spark.createDataFrame([(1, ITEM), (2, "short one"), (3, None)], "item_id long, text string")
    told = {r["doc_id"]: (r["contaminated"], r["items"]) for r in decontaminate.judged(docs, items).collect()}
    # the sixth has over six windows of the item, with one mapping of its slots
    assert told == {1: (True, "1"), 2: (True, "1"), 3: (False, ""), 4: (False, ""), 5: (False, ""), None: (True, "1"), 6: (True, "1")}
    clean = decontaminate.decontaminate(docs, items)
    assert clean.columns == docs.columns and {r["doc_id"] for r in clean.collect()} >= {3, 4, 5}
    assert decontaminate.decontaminate(docs, items.where("false")).count() == len(rows)


def test_slots_must_be_consistent():
    assert decontaminate.pattern(["a", "b", "a"]) == decontaminate.pattern(["x", "y", "x"]) != decontaminate.pattern(["x", "y", "y"])


def test_decontamination_against_containment(spark):
    sf = "/root/testdata/sf0.01"
    docs, items = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/benchmark.parquet")
    texts = [r["text"] for r in items.collect()]
    want = {r["doc_id"] for r in docs.collect() if any(t in r["text"] for t in texts)}
    assert {r["doc_id"] for r in decontaminate.judged(docs, items).where("contaminated").collect()} == want


def verdicts(spark, texts, items):
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    table = spark.createDataFrame(list(enumerate(items)), "item_id long, text string")
    told = {r["doc_id"]: r["items"] for r in decontaminate.judged(docs, table).collect()}
    return [told[i] for i in range(len(texts))]


NAMES = "Maria has 12 apples. Peter has 5 more than Maria. Anna takes 3 away."


def test_names_at_sentence_starts_are_slots(spark):
    other = "Sofia has 17 apples. Ahmed has 6 more than Sofia. Nadia takes 2 away."
    copies = [other, other.title(), other.upper(), other.lower(), "well said " + other.replace(" ", "\n"), "So. " + NAMES.upper()]
    clean = ["Sofia has 17 pears. Ahmed wants 6 fewer than Sofia. Nadia gives 2 away.", "Sofia has many apples. Ahmed has some more than Sofia."]
    assert verdicts(spark, copies + clean, [NAMES]) == ["0"] * len(copies) + [""] * len(clean)


def test_windows_of_few_words_meet_their_own_values(spark):
    dense = "Maria, Peter, Anna, Lukas, Clara and Jonas got 3, 4, 5, 6, 7 and 8 points in the last big round."
    items = ["Yes", "Name it", "What is 12 + 34?", "Sum Of All Odd Numbers Under One Hundred And Two", "WHO WROTE THE BOOK OF LOVE IN PARIS", dense]
    assert verdicts(spark, ["so: " + x + " ok" for x in items], items) == ["0", "1", "2", "3", "4", "5"]
    part = "Ida, Otto, Emil, Hugo, Paul and Ella got 9, 9, 9, 9, 9 and 8 points in the last big town."
    assert verdicts(spark, ["What is 12 + 35?", part, "name that"], items) == ["", "", ""]


def test_slots_are_consistent_over_the_whole_item(spark):
    item = "on each long day Maria buys some ripe fruit at the old stalls by a quiet canal under green trees and late at night Maria walks back home along the wide road"
    told = "on each long day {} buys some ripe fruit at the old mill of which nobody had ever told us and late at night {} walks back home along the wide bridge"
    crossed = "so then Sofia buys 17 apples for 3 dollars each and sells 5 of them to Ahmed while the weather stays fine over all of the hills"
    pets = "Tom has 3 cats and 5 dogs in his house"
    texts = [told.format("Sofia", "Sofia"), told.format("Sofia", "Nadia"), told.format("Sofia", "Nadia") + ". " + told.format("Nadia",
        "Nadia"), crossed, pets.replace("3", "4").replace("5", "4"), "Tom has 3 birds and 3 fish here", "Tim has 3 birds and 5 fish here"]
    assert verdicts(spark, texts, [item, ITEM, pets, "Tom has 3 birds and 3 fish here"]) == ["0", "", "0", "1", "2", "3", ""]
