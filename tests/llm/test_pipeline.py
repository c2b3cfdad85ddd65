"""The pipeline's stages against plain versions of what each decides, and its result as a whole."""

import collections
import re

import corpus_pipeline
from dagprobe.llm import common, line_rules, mixture, pii
from tests.llm.test_operators import WORDS, base_spans, brute_base, brute_components, rebuilt


def test_stages(spark, small):
    docs = common.table(spark, small, "documents")
    names = [n for n, _ in corpus_pipeline.STAGES]
    assert names == ["quality_rules", "near_duplicates", "personal_data", "mixture", "packing"]
    stages = dict(corpus_pipeline.STAGES)
    plain = {r.doc_id: r for r in docs.collect()}

    one = common.materialise(stages["quality_rules"](spark, docs, small), "one")
    kept = {r.doc_id: r.text for r in one.collect()}
    judged = {r.doc_id: r for r in line_rules.quality_rules(docs).collect()}
    assert one.columns == docs.columns and set(kept) == {i for i, r in judged.items() if r.kept}
    assert all(not brute_base(plain[i].text)[5] for i in kept) and all(kept[i] == judged[i].cleaned for i in kept)

    two = common.materialise(stages["near_duplicates"](spark, one, small), "two")
    assert {r.doc_id for r in two.collect()} == {i for i, _, _, stays in brute_components(list(kept.items()), 5) if stays}

    three = common.materialise(stages["personal_data"](spark, two, small), "three")
    extra = {r.doc_id: [x for x in r.spans.split(",") if x.startswith("secret")] for r in pii.digest(pii.personal_data(two)).collect()}
    for r in three.collect():
        spans = sorted((int(s), int(e), k) for k, s, e in (x.split(":") for x in base_spans(kept[r.doc_id]) + extra[r.doc_id]))
        text, end = "", 0
        for s, e, k in spans:
            if s >= end:
                text += kept[r.doc_id][end:s] + f"<{k.upper()}>"
            end = max(end, e)
        assert r.text == text + kept[r.doc_id][end:] and r.n_chars == len(r.text)

    four = common.materialise(stages["mixture"](spark, three, small), "four")
    times = {r.doc_id: r.taken // r["size"] for r in mixture.mix(three).collect() if r["size"]}
    assert collections.Counter(r.doc_id for r in four.collect()) == collections.Counter({i: n for i, n in times.items() if n})
    assert sum(len(WORDS.findall(r.text)) for r in four.collect()) > 0 and not re.search("@mail", " ".join(r.text for r in four.collect()))

    rebuilt(four, stages["packing"](spark, four, small).collect())


def test_rows_without_an_id_of_their_own(spark, small):
    """Null ids and shared ids: texts stay, are redacted at their own places, and are mixed."""
    prose = lambda i, n: " ".join(f"r{i}x{j}" for j in range(n))
    rows = [(None, prose(1, 30) + " a@mail.org"), (None, prose(2, 40) + " b@mail.org end"), (5, prose(3, 20) + " c@mail.org"), (5, "d@mail.org " + prose(4, 60)), (6, prose(5, 50)), (None, prose(5, 50)), (5, prose(3, 20) + " c@mail.org")]
    docs = spark.createDataFrame([(i, t, "en", "s", len(t)) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars int")
    stages = dict(corpus_pipeline.STAGES)
    two = common.materialise(stages["near_duplicates"](spark, docs, small), "two")
    assert sorted(map(str, ((r.doc_id, r.text) for r in two.collect()))) == sorted(map(str, rows[:5]))
    three = common.materialise(stages["personal_data"](spark, two, small), "three")
    want = [(i, re.sub("[a-d]@mail.org", "<EMAIL>", t)) for i, t in rows[:5]]
    assert sorted(map(str, ((r.doc_id, r.text) for r in three.collect()))) == sorted(map(str, want))
    four = stages["mixture"](spark, three, small)
    assert sorted(map(str, ((r.doc_id, r.text) for r in four.collect()))) == sorted(map(str, want))


CLASHES = ("lost", "kept", "cleaned", "often", "of_host", "q_words", "q_lines", "q_doc", "kept_id", "kept_row", "row", "row_key", "component", "mix_copies", "mix_row", "mix_copy", "r_merged", "r_row", "d", "d_row", "size", "spans", "base", "n_words")


def test_stages_keep_the_users_columns(spark, small):
    """Columns named like inner ones go through every stage as they are; null texts, empty texts and repeated rows too."""
    prose = lambda i, n: " ".join(f"c{i}x{j}" for j in range(n))
    rows = [(i, prose(i, 70) + (" m@mail.org" if i % 2 else ""), f"s{i % 3}", f"mine{i}") for i in range(12)] + [(20, None, None, "none"), (21, "", "s1", "blank"), (3, prose(3, 70) + " m@mail.org", "s0", "mine3")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string, own string").selectExpr("*", *[f"own AS {c}" for c in CLASHES])
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = common.materialise(stage(spark, docs, small), name)
        assert out.columns == docs.columns and out.count() > 5
        for r in out.collect():
            assert all(r[c] == r.own for c in CLASHES)
            want = dict((i, (t, s)) for i, t, s, _ in rows)[r.doc_id]
            assert r.source == want[1] and (r.text or "").replace("<EMAIL>", "m@mail.org") == (want[0] or "")
        assert stage(spark, docs.limit(0), small).count() == 0
    assert corpus_pipeline.STAGES[-1][1](spark, docs, small).count() >= 13
    assert corpus_pipeline.STAGES[-1][1](spark, docs.limit(0), small).count() == 0


def test_run(spark, small):
    out = corpus_pipeline.run(spark, small)
    assert out.columns == ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"] and out.count() > 100
