"""What kernels leave behind in a worker that later tasks use."""

from roadmatch import _tokenizer_assets
import pyarrow as pa

from roadmatch.llm import common, pair_bpe


def test_a_kernel_of_another_kind_lets_go_of_the_memory_of_runs():
    batch = pa.RecordBatch.from_arrays([pa.array(["some words of text"])], names=["text"])
    path = _tokenizer_assets.path("byte_bpe_50k.json")
    pair_bpe.coder.cache_clear()

    def encode(b):
        pair_bpe.coder(path).write_ids(b.column(0).to_pylist())
        yield b

    kind = common.by_batch(encode, "bpe")
    assert list(kind(iter([batch]))) == [batch] and list(kind(iter([batch]))) == [batch]
    assert pair_bpe.coder.cache_info().currsize == 1 and pair_bpe.coder(path).lead  # kept for the next task of its kind
    assert list(common.by_batch(lambda b: [b])(iter([batch]))) == [batch]
    assert pair_bpe.coder.cache_info().currsize == 0
