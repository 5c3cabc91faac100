"""Physical alternatives and whole experiments."""
