"""Training-data operators: counts, language, line and near duplicates, filters, mixing, token files."""
