"""Tables, models, samples and the readers of stores."""
