import pytest

pytest.importorskip("conceptsim.llm")
