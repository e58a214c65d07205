"""Training-data operators: tokenising, mixing, language and toxicity scoring, de-duplication, media,
chat formatting and placement.  Nothing else in the library imports this subpackage."""
