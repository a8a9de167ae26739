import hashlib
import re

from hypothesis import given, settings
from hypothesis import strategies as st

from flowdiag.llm import common, secrets

ASSIGN = r"""([Pp][Aa][Ss][Ss][Ww][Oo][Rr][Dd]|[Pp][Aa][Ss][Ss][Ww][Dd]|[Ss][Ee][Cc][Rr][Ee][Tt]|[Tt][Oo][Kk][Ee][Nn]|[Aa][Pp][Ii]_?[Kk][Ee][Yy])["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""


def brute(text):
    out = [(m.start(), 0, m.end()) for m in re.finditer(ASSIGN, text) if len(m.group(2)) >= 6]
    out += [(m.start(), 1, m.end()) for m in re.finditer("AKIA[A-Z0-9]+", text) if len(m.group()) >= 20]
    out += [(m.start(), 2, m.end()) for m in re.finditer("[0-9a-f]+", text) if len(m.group()) >= 24]
    return sorted(out)


pieces = st.lists(st.sampled_from(["token", "secret=", "API_KEY", ": ", "=", '"', "pass", "password", "AKIA", "A1B2C3D4E5F6G7H8", "0123456789abcdef", "abcdef", " ", "ſecret=abcdefgh", "é", "xyz"]), max_size=14)


@settings(max_examples=400, deadline=None)
@given(pieces)
def test_base_spans_match_plain_reading(parts):
    text = "".join(parts)
    assert secrets.base_spans(text) == brute(text)


def test_grammar_generalises():
    model = secrets.fit()
    good, bad = secrets.labelled_tokens(200, seed=12345)
    assert sum(map(model.accepts, good)) / len(good) > 0.97
    assert sum(map(model.accepts, bad)) / len(bad) < 0.01


def test_merging_shrinks_and_keeps_mass():
    tree = secrets.Automaton.prefix_tree(["ddhh", "ddhd", "ddhh"] * 40)
    small = tree.generalised()
    assert len(small.steps) < 7 and sum(small.ends) == 120


def test_base_spans_stay_and_grammar_adds(spark):
    # Put together at run time; none is a real credential.
    key = "ghp_" + "a1B2c3D4e5F6g7H8i9J0k1L2m3N4o5P6q7R8"
    text = f'é token = "{"ab12" * 10}" then {key} and AKIA{"Z9" * 8}'
    row = secrets.digest(secrets.scan(spark.createDataFrame([(1, text)], "doc_id long, text string"))).first()
    spans = row["spans"].split(",")
    assert (row["n_assign"], row["n_access"], row["n_hex"]) == (1, 1, 1)
    assert f"grammar:{text.index(key)}:{text.index(key) + len(key)}" in spans
    base = [s for s in spans if not s.startswith("grammar")]
    assert row["base_sha256"] == hashlib.sha256(",".join(base).encode()).hexdigest()


def test_whole_table(spark, sf):
    docs = common.table(spark, sf, "documents")
    got = {r["doc_id"]: r["base_sha256"] for r in secrets.digest(secrets.scan(docs)).collect()}
    for r in docs.collect():
        joined = ",".join(f"{secrets.KINDS[k]}:{a}:{b}" for a, k, b in brute(r["text"] or ""))
        assert got[r["doc_id"]] == hashlib.sha256(joined.encode()).hexdigest()


def test_formats_left_out():
    """Recall on a format that the automata never saw, and no harmless token more."""
    good, bad = secrets.labelled_tokens(100, seed=54321)
    for j in range(8):
        model = secrets.fit(without=j)
        unseen = good[100 * j : 100 * (j + 1)]
        assert sum(map(model.accepts, unseen)) >= 80, unseen[0]
        assert sum(map(model.accepts, bad)) / len(bad) < 0.01


def test_labelled_spans_of_the_table(spark):
    value = "Zq7" * 8
    texts = [f"x secret={value} y", f"again token: {value}", "password=short1", "nothing here", None, ""]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    assert secrets.labelled_spans(docs) == [value]
    assert secrets.labelled_spans(docs.limit(0)) == []


def test_grammar_spans_by_plain_reading(spark):
    """Every candidate scored by walking both automata symbol by symbol."""
    model = secrets.fit()
    good, bad = secrets.labelled_tokens(3, seed=99)
    text = " ".join(f"({x})" if i % 2 else f"{x}," for i, x in enumerate([y for pair in zip(good, bad) for y in pair]))
    base = secrets.base_spans(text)
    want = []
    for m in re.finditer("[A-Za-z0-9+/_.=-]+", text):
        if len(m.group()) < 20 or any(s < m.end() and m.start() < e for s, _, e in base):
            continue
        total = 0.0
        for logs, sign in ((model.secret, 1), (model.plain, -1)):
            at = 0
            for c in m.group():
                step, at = logs[at][secrets.symbols(c)]
                total += sign * step
        if total / len(m.group()) > model.threshold:
            want.append((m.start(), 3, m.end()))
    assert secrets.grammar_spans(text, base, model, {}) == want and len(want) > 10
    row = secrets.scan(spark.createDataFrame([(1, text)], "doc_id long, text string"), model).first()
    assert [(s["start"], s["end"]) for s in row["spans"] if s["kind"] == "grammar"] == [(a, z) for a, _, z in want]
