"""domrank: ranking uncertain objects by expected dominance, as DataFrame programs."""
