"""Operations on training corpora, each one a distributed operator with a plain-Python or SQL check in tests/llm."""
