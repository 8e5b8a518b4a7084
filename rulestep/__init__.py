"""Rule mining under threshold changes, as DataFrame plans."""
