"""Methods on pairs and sentences as DataFrame operators."""
