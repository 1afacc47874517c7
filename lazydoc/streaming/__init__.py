"""Documents that arrive: sessions of events, the guide of open calls, late results, periodic calls."""
