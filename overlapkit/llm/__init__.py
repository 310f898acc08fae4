"""Training-data operators: dedup, filters, tokenizers and extraction. Nothing else in the library imports this subpackage."""
