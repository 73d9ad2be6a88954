"""Operations for large training-text pipelines; nothing else in the library imports this subpackage."""
