"""From analysed rules to rounds of DataFrame plans."""
