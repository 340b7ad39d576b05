"""Workers keep no tokenizer for operators that do not need it."""

import pandas as pd
import pytest

from rangedraw.llm import near_dedup
from rangedraw.llm.tokens import encoder, vocabulary_path


@pytest.mark.parametrize("task,columns", [(near_dedup._profiles, ["doc_id", "text"]), (near_dedup._compare, ["a", "b", "share", "text"]), (near_dedup._confirm, ["block", "share", "rep", "bs", "text"]), (near_dedup._close_pairs, ["key", "cell"])])
def test_tokenizers_go_before_near_duplicates(task, columns):
    encoder(vocabulary_path("byte_bpe_50k.json")).encode(["some words"])
    assert encoder.cache_info().currsize
    list(task(iter([pd.DataFrame(columns=columns)])))
    assert not encoder.cache_info().currsize
