import pytest

from geosyn.llm import html_text as ht

BODY = "<article><h1>Head</h1><p>First words.</p></article>"


@pytest.mark.parametrize(
    "page",
    [
        "<html><head><title>x</title><body>" + BODY,
        "<html><head><title>x</title>" + BODY,
        "<html><head><meta charset=utf-8><script>var s = '<div>no</div>';</script><!-- <p>no</p> --><style>p{}</style><body>" + BODY,
        "<html><head lang='a>b'><title>x</title></head><body>" + BODY,
        "<html><head><noscript><p>no</p></noscript><link href=a></HEAD ><body>" + BODY,
        "<body><svg viewBox='0 0 1 1'/>" + BODY + "<math />",
        "<body><svg/>" + BODY + "<svg><text>no</text></svg>",
        "<body><svg a=b/><text>no</text></svg>" + BODY,
        "<body><SVG hidden/>" + BODY,
    ],
)
def test_heads_and_self_closed_elements(page):
    assert [b.text for b in ht.leaf_blocks(page)] == ["Head", "First words."]
