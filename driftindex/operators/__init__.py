"""Methods as DataFrame operators."""
