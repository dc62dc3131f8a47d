import pytest


@pytest.fixture(scope="session")
def docs_schema():
    return "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="session")
def tokenizer():
    from chronoagg import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")
