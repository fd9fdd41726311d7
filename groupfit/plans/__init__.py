"""Cost models and the choice they allow."""
