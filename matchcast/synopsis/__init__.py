"""Document synopses: heavy n-grams, bit planes, shapes, samples, and variants."""
