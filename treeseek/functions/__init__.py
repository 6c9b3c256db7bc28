"""Column functions: tokens and phrases, relevance scores, Dewey ids."""
