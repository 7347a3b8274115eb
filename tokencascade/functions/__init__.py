"""Part of the cascade tokenizer."""
