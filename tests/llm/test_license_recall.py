"""Notices with changed words are still found, ordinary text with their words is not."""

import random

from keyweave.llm import license_scan


def test_recall_of_edited_notices(spark):
    rng = random.Random(4)
    rows, want = [], {}
    for i in range(160):
        label, text = license_scan.NOTICES[i % len(license_scan.NOTICES)]
        words = text.split()
        if len(words) >= 20:  # one word in twenty is another
            for p in rng.sample(range(len(words)), len(words) // 20):
                words[p] = f"other{rng.randrange(99)}"
        around = [f"w{rng.randrange(999)}" for _ in range(60)]
        rows.append((i, " ".join(around[:30] + words + around[30:])))
        want[i] = label
    for i in range(160, 260):
        words = license_scan.NOTICES[i % len(license_scan.NOTICES)][1].split()
        rng.shuffle(words)
        rows.append((i, " ".join(words)))
    got = {r["doc_id"]: r["labels"].split(",") for r in license_scan.scan(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert sum(want[i] in got[i] for i in want) >= 0.95 * len(want)
    names = {label for label, _ in license_scan.NOTICES}
    assert sum(bool(names & set(got[i])) for i in range(160, 260)) <= 3
