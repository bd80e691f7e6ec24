import partialsky.api as sky


def test_names():
    assert all(hasattr(sky, n) for n in sky.__all__)
