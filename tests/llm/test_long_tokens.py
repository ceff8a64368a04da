import random
import string

from spectra.llm import secret_scan


def test_entropy_looks_at_all_of_a_long_token():
    on = {secret_scan.SHAPE.index(f) for f in ("entropy>3.2", "entropy>4")}
    secret = "".join(random.Random(3).sample(string.ascii_letters + string.digits, 60))
    assert on <= set(secret_scan.shape(secret))
    for token in ("a" * 256 + secret, "a" * 300 + secret + "a" * 300, "a" * 1000 + secret):
        assert on <= set(secret_scan.shape(token))
    assert not on & set(secret_scan.shape("a" * 1000))
    assert secret_scan._most_entropy(secret) == secret_scan._entropy(secret)
