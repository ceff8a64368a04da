"""The field on sentences written by hand, which no template made; and texts of very many secrets."""

import time

from spectra.llm import queries, secret_scan


def test_hand_written_notes(spark):
    """Secrets are between braces in the notes; none of them is matched by a fixed pattern."""
    tp = fp = fn = 0
    scanner = secret_scan.Scanner()
    for marked in queries.NOTES:
        text = marked.replace("{", "").replace("}", "")
        base, spans = scanner.scan([text])[0]
        assert base == []
        want, at, rest = set(), 0, marked
        while "{" in rest:
            a, z = rest.index("{"), rest.index("}")
            want.add(rest[a + 1 : z])
            rest = rest[z + 1 :]
        got = {text[a:z] for a, z, _ in spans}
        tp, fp, fn = tp + len(got & want), fp + len(got - want), fn + len(want - got)
    assert tp / (tp + fp) >= 0.9 and tp / (tp + fn) >= 0.7
    rows = queries.secret_notes(spark, "").collect()
    assert len(rows) == len(queries.NOTES) and sum(r.n_model for r in rows) == tp + fp


def test_words_decide():
    """The same token is a secret after some words and none after others."""
    scan = secret_scan.Scanner().scan
    assert [t for t in scan(["please note my password is kd83hf02x thanks"])[0][1]]
    assert not scan(["please note my flight was kd83hf02x thanks"])[0][1]


def test_many_secrets_in_one_text():
    scanner = secret_scan.Scanner()
    took = []
    for n in (2_000, 16_000):
        text = " ".join(f'token = "{i:040x}" and Authorization: Bearer Zx{i}Qw9eRt7yUi5oPa3sDf1gHj{i}' for i in range(n))
        start = time.perf_counter()
        base, spans = scanner.scan([text])[0]
        took.append(time.perf_counter() - start)
        ends = 0
        for a, z, k in spans:
            if k == "model":
                assert all(z <= x or y <= a for x, y, _ in base[max(0, ends - 3) : ends + 3])
            else:
                ends += 1
        assert ends == len(base) >= n
    assert took[1] < 24 * took[0] + 1
