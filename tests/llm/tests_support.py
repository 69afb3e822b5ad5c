"""Brute force shared by tests."""

from test_near_duplicates import brute


def components_of(texts: dict) -> dict:
    keys = sorted(texts)
    comp, _ = brute([texts[k] for k in keys])
    return {k: keys[c] for k, c in zip(keys, comp, strict=True)}
