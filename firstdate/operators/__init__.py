"""Methods: dating rules, duplicates, text models, measures, analysis and the operators around them."""
