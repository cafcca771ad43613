"""Methods: n-grams, language models, automata, training, decoding, measures."""
