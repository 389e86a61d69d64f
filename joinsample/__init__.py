"""Random samples of join results without the join, as Spark DataFrames."""


def __getattr__(name: str):
    # the call surface, loaded when asked for
    if name in ("sample_join", "SampleRequest", "JoinSample"):
        from .plans import api

        return getattr(api, name)
    if name in ("SampleSpec", "Info", "Cost"):
        from .plans import spec

        return getattr(spec, name)
    raise AttributeError(name)
