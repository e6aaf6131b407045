"""Public arithmetic: slots and masks, size bounds, modular columns."""
