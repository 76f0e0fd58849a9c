"""What a Python worker keeps of one operator while it works for another."""

import pyspark.cloudpickle as cloudpickle

from rulenet.llm import byte_bpe, common


def test_an_operator_leaves_no_tables_to_the_next():
    c = byte_bpe.codec(*byte_bpe._source("byte_bpe_50k.tiktoken"))
    c.encode("a few unremarkable words")

    def begins(operator):
        sent = cloudpickle.loads(cloudpickle.dumps(common.tidy(operator, lambda batches: batches)))  # as Spark sends it
        assert list(sent(iter([1, 2]))) == [1, 2]

    begins("byte_bpe")
    assert c.memory
    begins("quality")
    assert not c.memory


def test_remembered_pretokens_are_ids_alone():
    c = byte_bpe.codec(*byte_bpe._source("byte_bpe_50k.tiktoken"))
    text = "Unremarkable words, ñandú 12345 \n\n x"
    assert c.decode(c.encode(text)) == text.encode()
    assert all(isinstance(i, int) for entry in c.memory.values() for i in entry)
