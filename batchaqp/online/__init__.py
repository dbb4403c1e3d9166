"""Online stage: query description, owners' review, choice of sample, estimates with error bounds, answers."""
