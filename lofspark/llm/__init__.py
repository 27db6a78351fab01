"""Training-data operators: decontamination, near and exact deduplication, quality and toxicity scoring,
personal data, chat formatting, packing and compressed token files.  Nothing outside this subpackage imports it."""
