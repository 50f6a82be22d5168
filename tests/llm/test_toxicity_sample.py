"""The bound on labelled rows is not lowered to save memory."""

import inspect

from cardex.llm import toxicity


def test_bound():
    assert inspect.signature(toxicity.train).parameters["sample"].default >= 8000
